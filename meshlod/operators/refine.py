"""From fetched nodes to the mesh on the query plane, for sets of queries (column qid).

Nesting labels turn tree questions into range questions. Ranges of an antichain are disjoint, so
"which active node is above this one" is an as-of lookup: sort both by label and take the last active
one before, within buckets of labels; an active range is copied to every bucket it reaches into.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..config import materialize
from ..functions.lod import level_sql

BUCKET = 1 << 14


def _spread(active: DataFrame, bucket: int) -> DataFrame:
    return active.withColumn("bucket", F.explode(F.sequence(F.expr(f"enter DIV {bucket}"), F.expr(f"leave DIV {bucket}"))))


def uncovered(active: DataFrame, bucket: int = BUCKET) -> DataFrame:
    """Drop nodes below another node of the same query: of the ranges that begin before, the furthest
    end tells (ranges nest or are disjoint)."""
    rows = _spread(active, bucket)
    w = Window.partitionBy("qid", "bucket").orderBy("enter", F.desc("leave")).rowsBetween(Window.unboundedPreceding, -1)
    marked = rows.withColumn("reach", F.max("leave").over(w)).where(F.col("bucket") == F.expr(f"enter DIV {bucket}"))
    return marked.where("reach IS NULL OR reach < enter").drop("reach", "bucket")


def representatives(targets: DataFrame, active: DataFrame, bucket: int = BUCKET) -> DataFrame:
    """qid, enter, rep: the active node at or above each label; labels below none are left out."""
    here = _spread(active.select("qid", "enter", "leave", F.col("node_id").alias("rep")), bucket).select("qid", "bucket", "enter", F.lit(0).alias("kind"), F.struct("rep", "leave").alias("at"))
    asked = targets.select("qid", "enter").distinct().select("qid", F.expr(f"enter DIV {bucket}").alias("bucket"), "enter", F.lit(1).alias("kind"), F.lit(None).cast("struct<rep:bigint,leave:bigint>").alias("at"))
    w = Window.partitionBy("qid", "bucket").orderBy("enter", "kind").rowsBetween(Window.unboundedPreceding, 0)
    found = here.union(asked).withColumn("above", F.last("at", ignorenulls=True).over(w)).where("kind = 1 AND above.leave >= enter")
    return found.select("qid", "enter", F.col("above.rep").alias("rep"))


def set_form(fetched: DataFrame, queries: DataFrame) -> DataFrame:
    """Active nodes without iteration: fine enough here, the parent not fine enough at its own place,
    and no active node above. ``fetched`` has qid beside the node's columns."""
    own, up = level_sql("x", "y"), level_sql("px", "py")
    rows = fetched.join(F.broadcast(queries), "qid").where(f"e_low <= {own} AND (parent_id IS NULL OR e_high > {up})")
    return uncovered(rows.select(*fetched.columns))


def rounds(fetched: DataFrame, queries: DataFrame, seeds: str = "top", top: str = "e1") -> DataFrame:
    """Top-down splitting inside the fetched set. Seeds are the nodes that reach above the top plane
    (``top``) or, with ``orphans``, all whose parent wasn't fetched. A node too coarse for its place
    gives way to its fetched children. Columns: those of ``fetched``."""
    rows = materialize(fetched, "fetched")
    q = F.broadcast(queries)
    if seeds == "orphans":
        start = rows.join(rows.select("qid", F.col("node_id").alias("parent_id")), ["qid", "parent_id"], "left_anti")
    else:
        start = rows.join(q, "qid").where(f"e_high > {top} AND e_low <= {top}").select(*rows.columns)
    front, done = start.select(*rows.columns), []
    own = level_sql("x", "y")
    while True:
        judged = materialize(front.join(q, "qid").selectExpr(*(f"{c}" for c in rows.columns), f"e_low <= {own} OR left_id IS NULL AS fine"), "front")
        done.append(judged.where("fine").drop("fine"))
        split = judged.where("NOT fine")
        if not split.take(1):
            break
        kids = split.select("qid", F.explode(F.array("left_id", "right_id")).alias("node_id")).distinct()
        front = rows.join(kids, ["qid", "node_id"], "left_semi").select(*rows.columns)
    out = done[0]
    for d in done[1:]:
        out = out.union(d)
    return uncovered(out.distinct())


def edges(pairs: DataFrame, active: DataFrame) -> DataFrame:
    """qid, a, b: each fetched link (qid, a_enter, b_enter) between the active nodes at or above its
    ends; ends above the cut have none. This also joins the meshes of neighbouring strips."""
    ends = pairs.select("qid", F.col("a_enter").alias("enter")).union(pairs.select("qid", F.col("b_enter")))
    rep = representatives(ends, active)
    a = pairs.join(rep.select("qid", F.col("enter").alias("a_enter"), F.col("rep").alias("ra")), ["qid", "a_enter"])
    both = a.join(rep.select("qid", F.col("enter").alias("b_enter"), F.col("rep").alias("rb")), ["qid", "b_enter"]).where("ra <> rb")
    return both.select("qid", F.least("ra", "rb").alias("a"), F.greatest("ra", "rb").alias("b")).distinct()


def fetched_links(links: DataFrame, fetched: DataFrame) -> DataFrame:
    """qid, a_enter, b_enter of the links both of whose ends were fetched."""
    end = lambda k: fetched.select("qid", F.col("node_id").alias(k), F.col("enter").alias(f"{k}_enter"))
    return links.select("a", "b").join(end("a"), "a").join(end("b"), ["qid", "b"]).select("qid", "a_enter", "b_enter")


def by_wings(tree: list[dict], wanted, root: int) -> tuple[set[int], set[tuple[int, int]]]:
    """Literal splitting in memory, coarsest node first: both children take over the wings, every other
    neighbour goes to the child that has a finest edge to it. A cross-check for small trees; each row
    needs node_id, left_id, right_id, err, x, y and leaf_edges (neighbour leaf ids by leaf)."""
    by_id = {r["node_id"]: r for r in tree}
    below: dict[int, set[int]] = {}

    def leaves(i: int) -> set[int]:
        if i not in below:
            r = by_id[i]
            below[i] = {i} if r["left_id"] is None else leaves(r["left_id"]) | leaves(r["right_id"])
        return below[i]

    def joined(i: int, j: int) -> bool:
        return any(n in leaves(j) for k in leaves(i) for n in by_id[k]["leaf_edges"])

    near: dict[int, set[int]] = {root: set()}
    splits = True
    while splits:
        splits = False
        for i in sorted(near, key=lambda i: (-by_id[i]["err"], i)):
            r = by_id[i]
            if r["left_id"] is None or r["err"] <= wanted(r["x"], r["y"]):
                continue
            a, b = r["left_id"], r["right_id"]
            near[a], near[b] = {b}, {a}
            wings = {r["wing_left"], r["wing_right"]} & near[i]
            for n in near.pop(i):
                near[n].discard(i)
                for kid in (a, b):
                    if n in wings or joined(kid, n):
                        near[kid].add(n)
                        near[n].add(kid)
            splits = True
            break
    return set(near), {(min(a, b), max(a, b)) for a in near for b in near[a]}
