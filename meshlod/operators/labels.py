"""Nesting labels: ``a`` is an ancestor of ``b`` iff ``b.enter`` lies in ``[a.enter, a.leave]``.

Values that run up or down the tree are worked out by pointer doubling: each node knows an ancestor and what
lies between; a round doubles the distance. So a tree of depth d takes log2(d) rounds, not d.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..config import materialize


def with_parents(nodes: DataFrame) -> DataFrame:
    """Parent ids from the children's: one join."""
    pairs = nodes.where("left_id IS NOT NULL").select(F.col("node_id").alias("parent_id"), F.explode(F.array("left_id", "right_id")).alias("node_id"))
    return nodes.drop("parent_id").join(pairs, "node_id", "left")


def gather(nodes: DataFrame, values: dict[str, str], name: str) -> DataFrame:
    """node_id and, for each column of ``values`` ('min' or 'max'), that of its whole subtree. After k rounds a
    node has seen all descendants less than 2**k generations away."""
    best = {"min": (F.min, F.least), "max": (F.max, F.greatest)}
    state = materialize(nodes.select("node_id", F.col("parent_id").alias("jump"), *values), name)
    while state.where("jump IS NOT NULL").take(1):
        offered = state.where("jump IS NOT NULL").groupBy(F.col("jump").alias("node_id")).agg(*(best[how][0](c).alias(f"new_{c}") for c, how in values.items()))
        there = state.where("jump IS NOT NULL").select(F.col("node_id").alias("jump"), F.col("jump").alias("further"))
        wide = state.join(there, "jump", "left").select("node_id", F.col("further").alias("jump"), *values).join(offered, "node_id", "left")
        state = materialize(wide.select("node_id", "jump", *(best[how][1](c, F.coalesce(f"new_{c}", c)).alias(c) for c, how in values.items())), name)
    return state.drop("jump")


def path_sums(nodes: DataFrame, values: list[str], name: str) -> DataFrame:
    """node_id and the sums of each column from the node up to its root."""
    state = materialize(nodes.select("node_id", F.col("parent_id").alias("jump"), *values), name)
    while state.where("jump IS NOT NULL").take(1):
        there = state.select(F.col("node_id").alias("jump"), F.col("jump").alias("further"), *(F.col(c).alias(f"there_{c}") for c in values))
        state = materialize(state.join(there, "jump", "left").select("node_id", F.col("further").alias("jump"), *((F.col(c) + F.coalesce(f"there_{c}", F.lit(0))).alias(c) for c in values)), name)
    return state.drop("jump")


def tops(pairs: DataFrame, name: str = "tops") -> DataFrame:
    """old, new: the last ancestor of each node, for ``pairs`` (node_id, parent_id) of a forest; roots stay."""
    state = materialize(pairs.select(F.col("node_id").alias("old"), F.coalesce("parent_id", "node_id").alias("new")), name)
    while True:
        step = state.join(state.select(F.col("old").alias("new"), F.col("new").alias("up")), "new").select("old", F.col("up").alias("new"), (F.col("up") != F.col("new")).alias("moved"))
        state = materialize(step, name)
        if not state.where("moved").take(1):
            return state.drop("moved")
        state = state.drop("moved")


def _first_labels(roots: DataFrame) -> DataFrame:
    """node_id, first: where each root's labels begin, roots in the order of their ids. Ranges of ids are summed
    apart; only the sums of the ranges come together."""
    parts = roots.sparkSession.conf.get("spark.sql.shuffle.partitions")
    size = 2 * F.col("leaf_count") - 1
    ranged = materialize(roots.select("node_id", size.alias("size")).repartitionByRange(int(parts), "node_id").withColumn("part", F.spark_partition_id()), "roots")
    before = F.coalesce(F.sum("size").over(Window.partitionBy("part").orderBy("node_id").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    sums = ranged.groupBy("part").agg(F.sum("size").alias("size"))
    starts = sums.select("part", F.coalesce(F.sum("size").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("start"))
    return ranged.withColumn("before", before).join(F.broadcast(starts), "part").select("node_id", (F.col("start") + F.col("before")).alias("first"))


def nesting(nodes: DataFrame) -> DataFrame:
    """Pre-order labels enter and leave, and depth. A subtree of m leaves has 2m - 1 nodes, so a left child
    follows its parent and a right child what the left one, which holds the parent's other leaves, takes.
    Roots (a forest has several) follow one another by id."""
    over = nodes.select(F.col("node_id").alias("parent_id"), F.col("leaf_count").alias("all"), "right_id")
    own = nodes.select("node_id", "parent_id", "leaf_count").join(over, "parent_id", "left")
    step = 1 + F.when(F.col("node_id") == F.col("right_id"), 2 * (F.col("all") - F.col("leaf_count")) - 1).otherwise(0)
    first = _first_labels(nodes.where("parent_id IS NULL"))
    own = own.join(first, "node_id", "left").select("node_id", "parent_id", F.when(F.col("parent_id").isNull(), F.col("first")).otherwise(step).cast("long").alias("enter"), F.when(F.col("parent_id").isNull(), 0).otherwise(1).alias("depth"))
    labels = path_sums(own, ["enter", "depth"], "labels")
    return nodes.drop("enter", "leave", "depth").join(labels, "node_id").withColumn("leave", F.col("enter") + 2 * F.col("leaf_count") - 2)


def footprints(nodes: DataFrame) -> DataFrame:
    """Bounding rectangle of each node's descendants and its own point."""
    box = nodes.select("node_id", "parent_id", F.col("x").alias("fx0"), F.col("x").alias("fx1"), F.col("y").alias("fy0"), F.col("y").alias("fy1"))
    return nodes.drop("fx0", "fx1", "fy0", "fy1").join(gather(box, {"fx0": "min", "fx1": "max", "fy0": "min", "fy1": "max"}, "boxes"), "node_id")
