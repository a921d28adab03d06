"""Tilted cuts: a rectangle and a level of detail that varies with the place.

Plans differ in what they read. One box reads the whole LOD range over the rectangle; the staircase
reads k boxes, each only up to its own top; the resolved plan reads the nodes on the plane and finds
the ends of their links by label. ``repair='parent'`` lets a box reach down to the level wanted at the
place of a node's parent, without which nodes near a border of strips get lost.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.lod import Level, TiltedQuery, inside_sql, level_sql, query_table
from . import refine

NODE = ("node_id", "x", "y", "z", "e_low", "e_high", "parent_id", "left_id", "right_id", "px", "py", "enter", "leave")


def strips(q: TiltedQuery, k: int) -> list[tuple[float, float, float, float, float, float]]:
    """k equal strips along the tilt: x0, x1, y0, y1, e0, e1. A plane tilted along both axes is cut
    along y; each strip gets its true range of levels."""
    r = q.rect
    out = []
    along_x = q.dx and not q.dy
    for i in range(k):
        lo, hi = i / k, (i + 1) / k
        if along_x:
            x0, x1, y0, y1 = r.x0 + lo * (r.x1 - r.x0), r.x0 + hi * (r.x1 - r.x0), r.y0, r.y1
        else:
            x0, x1, y0, y1 = r.x0, r.x1, r.y0 + lo * (r.y1 - r.y0), r.y0 + hi * (r.y1 - r.y0)
        corners = [q.at(x, y) for x in (x0, x1) for y in (y0, y1)]
        out.append((x0, x1, y0, y1, min(corners), max(corners)))
    return out


def box_table(spark, plans: list[list[tuple]]) -> DataFrame:
    """qid, strip and the box; at most a few dozen rows a query."""
    rows = [(i, j, *map(float, b)) for i, boxes in enumerate(plans) for j, b in enumerate(boxes)]
    return spark.createDataFrame(rows, "qid int, strip int, bx0 double, bx1 double, by0 double, by1 double, be0 double, be1 double")


def strip_table(queries: DataFrame, ks: tuple[int, ...]) -> DataFrame:
    """``strips`` for a table of queries of any size, each cut into every number of ``ks``: qid, k, strip and the box."""
    rows = queries.withColumn("k", F.explode(F.array(*map(F.lit, ks)))).withColumn("strip", F.explode(F.expr("sequence(0, k - 1)")))
    along_x = (F.col("dx") != 0) & (F.col("dy") == 0)
    for axis, cut in (("x", along_x), ("y", ~along_x)):
        a, b = F.col(f"{axis}0"), F.col(f"{axis}1")
        for end, step in ((0, F.col("strip")), (1, F.col("strip") + 1)):
            rows = rows.withColumn(f"b{axis}{end}", F.when(cut, a + step / F.col("k") * (b - a)).otherwise((a, b)[end]))
    corners = ", ".join(level_sql(x, y) for x in ("bx0", "bx1") for y in ("by0", "by1"))
    return rows.select("qid", "k", "strip", "bx0", "bx1", "by0", "by1", F.expr(f"LEAST({corners})").alias("be0"), F.expr(f"GREATEST({corners})").alias("be1"))


def fetch(mesh: DataFrame, queries: DataFrame, boxes: DataFrame, repair: str = "parent") -> DataFrame:
    """All boxes in one scan: a broadcast range join, then one row for each query and node."""
    low = f"LEAST(be0, {level_sql('px', 'py')})" if repair == "parent" else "be0"
    plan = F.broadcast(boxes.join(queries, "qid"))
    hit = mesh.select(*NODE).join(plan, F.expr(f"x BETWEEN bx0 AND bx1 AND y BETWEEN by0 AND by1 AND e_low <= be1 AND (parent_id IS NULL OR e_high > {low})"))
    return hit.select("qid", *NODE).dropDuplicates(["qid", "node_id"])


def staircase_fetch(mesh: DataFrame, queries: list[TiltedQuery], k: int | list[int] = 1, repair: str = "parent") -> tuple[DataFrame, DataFrame]:
    """The fetched rows and the query table. k = 1 is the one-box plan; a list gives each query its k."""
    spark = mesh.sparkSession
    ks = [k] * len(queries) if isinstance(k, int) else k
    q = query_table(spark, queries)
    return fetch(mesh, q, box_table(spark, [strips(x, n) for x, n in zip(queries, ks, strict=True)]), repair), q


def one_box(mesh: DataFrame, queries: list[TiltedQuery], repair: str = "parent") -> DataFrame:
    """qid and the nodes of each cut by a single box."""
    return staircase(mesh, queries, 1, repair)


def staircase(mesh: DataFrame, queries: list[TiltedQuery], k: int | list[int] = 2, repair: str = "parent", seeds: str = "orphans") -> DataFrame:
    """``repair='none'`` refines as printed, from the seeds; ``'ancestor'`` also drops what an active
    ancestor covers; ``'parent'`` is the set form on the wider fetch."""
    rows, q = staircase_fetch(mesh, queries, k, repair)
    if repair == "parent":
        return refine.set_form(rows, q)
    return refine.rounds(rows, q, seeds)


def cut_edges(mesh: DataFrame, links: DataFrame, queries: list[TiltedQuery], k: int | list[int] = 1) -> DataFrame:
    """qid, a, b of the refined mesh, strips stitched: representatives of the ends of fetched links."""
    rows, q = staircase_fetch(mesh, queries, k)
    return refine.edges(refine.fetched_links(links, rows), refine.set_form(rows, q))


def plane_only(mesh: DataFrame, queries: DataFrame) -> DataFrame:
    """The least that can be read: nodes whose interval meets the plane at their own place."""
    return mesh.select(*NODE).join(F.broadcast(queries), F.expr(f"{inside_sql()} AND e_low <= {level_sql('x', 'y')} AND e_high > {level_sql('x', 'y')}")).select("qid", *NODE)


def candidates(mesh: DataFrame, queries: DataFrame) -> DataFrame:
    """What the resolved plan reads: nodes fine enough at their own place whose parent isn't at its."""
    own, up = level_sql("x", "y"), level_sql("px", "py")
    rows = mesh.select(*NODE).join(F.broadcast(queries), F.expr(f"{inside_sql()} AND e_low <= {own} AND (parent_id IS NULL OR e_high > {up})"))
    return rows.select("qid", *NODE)


def resolved(mesh: DataFrame, queries: DataFrame) -> DataFrame:
    """The cut without any box: one filter on a node's own and its parent's place, then the labels."""
    return refine.uncovered(candidates(mesh, queries))


def by_level(mesh: DataFrame, level: Level) -> DataFrame:
    """The cut at any level of detail that is a function of the place, over the whole terrain: node_id, enter,
    leave, qid (0)."""
    own, up = level(F.col("x"), F.col("y")), level(F.col("px"), F.col("py"))
    act = mesh.where((F.col("err") <= own) & (F.col("parent_id").isNull() | (F.col("e_high") > up)))
    return refine.uncovered(act.select(F.lit(0).alias("qid"), "node_id", "enter", "leave"))


def resolved_edges(mesh: DataFrame, links_t: DataFrame, active: DataFrame) -> DataFrame:
    """qid, a, b: each active node's own (tie-inclusive) links, the other end looked up by its label,
    fetched or not."""
    label = mesh.select(F.col("node_id").alias("other"), F.col("enter").alias("b_enter"))
    both = links_t.select("a", "b").union(links_t.select("b", "a")).toDF("node_id", "other")
    mine = both.join(active.select("qid", "node_id", F.col("enter").alias("a_enter")), "node_id").join(label, "other")
    return refine.edges(mine.select("qid", "a_enter", "b_enter"), active)


def zones(mesh: DataFrame, parts: DataFrame) -> DataFrame:
    """Several rectangles, each at its own flat level: one broadcast range join."""
    from .flat import cut_many

    return cut_many(mesh, parts)
