"""Competing structures and plans, with the pages and rounds they cost."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import materialize
from ..functions.lod import inside_sql, level_sql

TREE = ("node_id", "parent_id", "left_id", "right_id", "x", "y", "err", "fx0", "fx1", "fy0", "fy1")
_MEETS = "fx1 >= x0 AND fx0 <= x1 AND fy1 >= y0 AND fy0 <= y1"


def walk(tree: DataFrame, queries: DataFrame, depth: int = 1) -> DataFrame:
    """qid, node_id, parent_id, round, final: every node that a walk from the root fetches.

    Each round keeps the nodes whose footprint meets the rectangle; those fine enough for their place
    are final, the others are replaced by their children through an id join. ``depth`` > 1 prefetches
    that many generations in a round: fewer rounds, more rows. One round is one fetch of the
    level-at-a-time walk, one split of the node-at-a-time walk is one fetch each."""
    extra = [c for c in ("page_id",) if c in tree.columns]
    rows = tree.select(*TREE, *extra)
    q = F.broadcast(queries)
    front = rows.where("parent_id IS NULL").crossJoin(F.broadcast(queries.select("qid"))).select("qid", *TREE, *extra)
    out, number, unroll = [], 0, 4
    while True:
        parts = []
        for _ in range(unroll):
            judged = front.join(q, "qid").where(_MEETS).selectExpr("qid", *TREE, *extra, f"{number} AS round", f"err <= {level_sql('x', 'y')} OR left_id IS NULL AS fine", f"{inside_sql()} AS within")
            parts.append(judged)
            kids = judged.where("NOT fine").select("qid", F.explode(F.array("left_id", "right_id")).alias("node_id"))
            front = kids.join(rows, "node_id").select("qid", *TREE, *extra)
            number += 1
        batch = parts[0]
        for p in parts[1:]:
            batch = batch.union(p)
        out.append(materialize(batch, "walk"))
        front = materialize(front, "walk-front")
        if not front.take(1):
            break
    done = out[0]
    for d in out[1:]:
        done = done.union(d)
    return done.select("qid", "node_id", "parent_id", F.expr(f"round DIV {depth}").alias("round"), (F.col("fine") & F.col("within")).alias("final"), "fine", *extra)


def walk_cost(visited: DataFrame) -> DataFrame:
    """qid, rounds, splits, rows_read, rows_kept: of the level-at-a-time (rounds) and node-at-a-time
    (splits) walks."""
    return visited.groupBy("qid").agg((F.max("round") + 1).cast("long").alias("rounds"), F.count_if(~F.col("fine")).alias("splits"), F.count("*").alias("rows_read"), F.count_if("final").alias("rows_kept"))


def prefetch_rows(tree: DataFrame, visited: DataFrame, depth: int) -> DataFrame:
    """qid, fetches, rows_read of a walk that fetches ``depth`` generations below each node it asks
    for: the asked nodes are those at every depth-th round; their next generations come along whole."""
    extra = visited.where(f"(round % {depth}) = 0").select("qid", "node_id", "round")
    got, front = extra.select("qid", "node_id"), extra.select("qid", "node_id")
    kids = tree.where("left_id IS NOT NULL").select("node_id", F.explode(F.array("left_id", "right_id")).alias("kid"))
    for _ in range(depth - 1):
        front = front.join(kids, "node_id").select("qid", F.col("kid").alias("node_id"))
        got = got.union(front)
    rows = got.distinct().groupBy("qid").agg(F.count("*").alias("rows_read"))
    asks = extra.groupBy("qid").agg(F.countDistinct("round").alias("fetches"))
    return asks.join(rows, "qid")


def lod_quadtree(tree: DataFrame, queries: DataFrame) -> DataFrame:
    """qid, node_id, part, round: all that the collapse tree needs under a spatial index on (x, y, err) points.

    ``box``: points in the rectangle from the finest wanted level to the dataset's largest, found by the
    index in round 0. ``child``: the children of box nodes, which hold the leaves of the result and whose
    own errors lie below the box; by id, in round 1. ``walk``: what the walk down the tree needs besides,
    ancestors and nodes that are reached through a parent whose own point lies outside the rectangle;
    by id, a level of the tree in each round."""
    visited = walk(tree, queries).select("qid", "node_id", F.col("round").alias("at"))
    box = materialize(tree.join(F.broadcast(queries), F.expr(f"{inside_sql()} AND err >= e0")).select("qid", "node_id", "left_id", "right_id"), "box")
    have = box.select("qid", "node_id")
    kids = materialize(box.where("left_id IS NOT NULL").select("qid", F.explode(F.array("left_id", "right_id")).alias("node_id")).join(have, ["qid", "node_id"], "left_anti"), "children")
    rest = visited.join(have, ["qid", "node_id"], "left_anti").join(kids, ["qid", "node_id"], "left_anti").select("qid", "node_id", F.lit("walk").alias("part"), (F.col("at") + 1).alias("round"))
    return have.select("*", F.lit("box").alias("part"), F.lit(0).alias("round")).union(kids.select("*", F.lit("child").alias("part"), F.lit(1).alias("round"))).union(rest)


def quadtree_result(tree: DataFrame, queries: DataFrame, fetched: DataFrame) -> DataFrame:
    """qid, node_id: the flat cut out of nothing but the fetched nodes: fine enough, and the parent, which
    has to be among them, not."""
    rows = materialize(fetched.select("qid", "node_id").join(tree.select("node_id", "parent_id", "x", "y", "err"), "node_id"), "fetched")
    up = rows.select("qid", F.col("node_id").alias("parent_id"), F.col("err").alias("parent_err"))
    both = rows.join(up, ["qid", "parent_id"], "left").join(F.broadcast(queries), "qid")
    return both.where(f"{inside_sql()} AND err <= e0 AND (parent_id IS NULL OR parent_err > e0)").select("qid", "node_id")


def visibility(points: DataFrame, side: int, tile: int, view: int, rays: int = 32, eye: float = 0.0) -> DataFrame:
    """view_cell, tile, samples, seen: how much of each tile the centre of each view cell sees.

    Rays of one-cell steps leave every view cell; a sample is seen if its slope from the eye is at
    least the largest slope before it on the ray: one running maximum in a window for each ray."""
    spark = points.sparkSession
    per = side // view
    cells = spark.range(view * view).selectExpr("id AS view_cell", f"CAST((id % {view}) * {per} + {per // 2} AS INT) AS vx", f"CAST((id DIV {view}) * {per} + {per // 2} AS INT) AS vy")
    ray = cells.withColumn("ray", F.explode(F.sequence(F.lit(0), F.lit(rays - 1)))).withColumn("step", F.explode(F.sequence(F.lit(1), F.lit(side))))
    angle = F.col("ray") * (2 * 3.141592653589793 / rays)
    at = ray.withColumn("gx", F.round(F.col("vx") + F.col("step") * F.cos(angle)).cast("int")).withColumn("gy", F.round(F.col("vy") + F.col("step") * F.sin(angle)).cast("int")).where(f"gx BETWEEN 0 AND {side - 1} AND gy BETWEEN 0 AND {side - 1}")
    heights = points.select("gx", "gy", "z")
    eyes = points.select(F.col("gx").alias("vx"), F.col("gy").alias("vy"), (F.col("z") + eye).alias("vz"))
    seen = at.join(heights, ["gx", "gy"]).join(eyes, ["vx", "vy"]).withColumn("slope", (F.col("z") - F.col("vz")) / F.col("step"))
    from pyspark.sql import Window

    w = Window.partitionBy("view_cell", "ray").orderBy("step").rowsBetween(Window.unboundedPreceding, -1)
    seen = seen.withColumn("before", F.max("slope").over(w)).withColumn("tile", (F.expr(f"gy DIV {tile}") * F.lit(side // tile) + F.expr(f"gx DIV {tile}")).cast("long"))
    return seen.groupBy("view_cell", "tile").agg(F.count("*").alias("samples"), F.count_if(F.expr("before IS NULL OR slope >= before")).alias("seen"))


ENTRIES = 128  # of a page of the visibility table
SCHEMES = ("indexed_vertical", "vertical", "horizontal")


def stored_visibility(vis: DataFrame, scheme: str = "indexed_vertical") -> DataFrame:
    """The entries a storage scheme keeps: the vertical ones only those of tiles in sight."""
    rows = vis.select("view_cell", "tile", (F.col("seen") / F.col("samples")).alias("degree"))
    return rows if scheme == "horizontal" else rows.where("degree > 0")


def visibility_pages(vis: DataFrame, tiles: int, views: int, scheme: str = "indexed_vertical") -> DataFrame:
    """view_cell, vis_pages: pages read for a view cell's entries. Horizontal: an entry for each tile, in
    sight or not. Vertical: the tiles in sight, behind a pointer for each tile. Indexed: the tiles in
    sight, behind an index page of view cells."""
    if scheme not in SCHEMES:
        raise ValueError(f"unknown storage scheme: {scheme}")
    seen = vis.groupBy("view_cell").agg(F.count_if(F.col("seen") > 0).alias("entries"))
    pages = F.ceil(F.col("entries") / ENTRIES)
    if scheme == "horizontal":
        pages = F.lit(-(-tiles // ENTRIES))
    elif scheme == "vertical":
        pages = pages + -(-tiles // ENTRIES)
    else:
        depth, over = 1, -(-views // ENTRIES)
        while over > 1:
            depth, over = depth + 1, -(-over // ENTRIES)
        pages = pages + depth
    return seen.select("view_cell", pages.cast("long").alias("vis_pages"))


def visibility_tree(mesh: DataFrame, vis: DataFrame, queries: DataFrame, views: DataFrame, side: int, tile: int, ladder: list[float]) -> DataFrame:
    """qid, up, tile, rung, nodes: the copies that a query reads. A tree over the tiles: a node of level
    ``up`` stands for 2**up x 2**up tiles and has copies at the rungs from 2 * up on, which are prebuilt
    levels. Of tiles in sight that meet the rectangle each asks for the coarsest rung that is fine
    enough, two rungs coarser if it is mostly hidden. The highest node whose copies begin no coarser than
    what all its tiles ask for stands for them, at the finest rung asked for. ``views``: qid, view_cell."""
    per = side // tile
    levels = per.bit_length() - 1
    seen = stored_visibility(vis).join(views, "view_cell").join(F.broadcast(queries), "qid")
    tx, ty = f"(tile % {per}) * {tile}", f"(tile DIV {per}) * {tile}"
    met = seen.where(f"{tx} <= x1 AND {tx} + {tile - 1} >= x0 AND {ty} <= y1 AND {ty} + {tile - 1} >= y0")
    rung = F.lit(0)
    for k, e in enumerate(ladder):
        rung = F.when(F.lit(e) <= F.expr(level_sql(f"({tx})", f"({ty})")), k).otherwise(rung)
    asked = met.select("qid", "tile", F.least(F.lit(len(ladder) - 1), rung + F.when(F.col("degree") < 0.25, 2).otherwise(0)).alias("rung"))
    over = lambda up: (F.shiftright(F.expr(f"tile DIV {per}"), up) * per + F.shiftright(F.expr(f"tile % {per}"), up)).cast("long")
    every = asked.withColumn("up", F.explode(F.sequence(F.lit(0), F.lit(levels))))
    group = F.lit(None).cast("long")
    for up in range(levels + 1):
        group = F.when(F.col("up") == up, over(up)).otherwise(group)
    every = every.withColumn("group", group)
    least = every.groupBy("qid", "up", "group").agg(F.min("rung").alias("rung"))
    fit = every.select("qid", "tile", "up", "group").join(least.where("rung >= 2 * up"), ["qid", "up", "group"])
    chosen = fit.groupBy("qid", "tile").agg(F.max(F.struct("up", "group", "rung")).alias("c")).select("qid", "c.up", F.col("c.group").alias("tile"), "c.rung").distinct()
    steps = mesh.sparkSession.createDataFrame(list(enumerate(ladder)), "rung int, level double")
    copies = mesh.join(F.broadcast(steps), F.expr("e_low <= level AND e_high > level"))
    cell = lambda c, up: F.least(F.lit((per >> up) - 1), F.floor(F.col(c) / (tile << up)))
    sizes = None
    for up in range(levels + 1):
        one = copies.where(F.col("rung") >= 2 * up).groupBy((cell("y", up) * per + cell("x", up)).cast("long").alias("tile"), "rung").agg(F.count("*").alias("nodes")).select(F.lit(up).alias("up"), "tile", "rung", "nodes")
        sizes = one if sizes is None else sizes.union(one)
    return chosen.join(sizes, ["up", "tile", "rung"], "left").select("qid", "up", "tile", "rung", F.coalesce("nodes", F.lit(0)).cast("long").alias("nodes"))


def visibility_inner(chosen: DataFrame, per: int) -> DataFrame:
    """qid, inner: the nodes of the tree over the tiles that lie above those chosen, each of which is read."""
    levels = per.bit_length() - 1
    above = chosen.withColumn("high", F.explode(F.expr(f"IF(up < {levels}, SEQUENCE(up + 1, {levels}), CAST(ARRAY() AS ARRAY<INT>))")))
    group = F.expr(f"SHIFTRIGHT(tile DIV {per}, high - up) * {per} + SHIFTRIGHT(tile % {per}, high - up)")
    return above.select("qid", "high", group.alias("group")).distinct().groupBy("qid").agg(F.count("*").alias("inner"))


def pyramid(mesh: DataFrame, levels: list[float]) -> DataFrame:
    """A fixed set of prebuilt resolutions: level, node_id, x, y, z."""
    steps = mesh.sparkSession.createDataFrame([(float(e),) for e in levels], "level double")
    return mesh.join(F.broadcast(steps), F.expr("e_low <= level AND e_high > level")).select("level", "node_id", "x", "y", "z")


def snap(levels: list[float], e: float) -> float:
    """The coarsest prebuilt level that is fine enough, else the finest."""
    fit = [x for x in levels if x <= e]
    return max(fit) if fit else min(levels)
