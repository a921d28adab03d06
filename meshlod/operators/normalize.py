"""From raw errors to levels of detail: monotone errors, intervals, the overlap test."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .labels import gather

INF = float("inf")


def monotone(nodes: DataFrame) -> DataFrame:
    """``err``: 0 at leaves, else the largest raw error in the subtree, so no parent is finer than a child."""
    start = nodes.select("node_id", "parent_id", F.when(F.col("left_id").isNull(), F.lit(0.0)).otherwise(F.col("raw_err")).alias("err"))
    return nodes.drop("err").join(gather(start, {"err": "max"}, "errors"), "node_id")


def intervals(nodes: DataFrame) -> DataFrame:
    """e_low = err, e_high = the parent's err, infinity at a root: one self join."""
    above = nodes.select(F.col("node_id").alias("parent_id"), F.col("err").alias("e_high"))
    return nodes.drop("e_low", "e_high").join(above, "parent_id", "left").withColumn("e_low", F.col("err")).withColumn("e_high", F.coalesce("e_high", F.lit(INF)))


def overlaps(a_low: Column, a_high: Column, b_low: Column, b_high: Column) -> Column:
    """Whether two half-open intervals share a level."""
    return F.greatest(a_low, b_low) < F.least(a_high, b_high)
