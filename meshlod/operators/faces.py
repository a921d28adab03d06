"""Triangles of a cut."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def by_triple(edges: DataFrame) -> DataFrame:
    """Every three mutually joined points, a < b < c: two equi-joins."""
    ab, bc, ac = edges.toDF("a", "b"), edges.toDF("b", "c"), edges.toDF("a", "c")
    return ab.join(bc, "b").join(ac, ["a", "c"], "left_semi").select("a", "b", "c")


def by_angle(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """Neighbours in the order of their angle around each point; two that follow one another, are
    joined and stand less than half a turn apart close a face. One window shuffle, linear in the edges."""
    place = nodes.select(F.col("node_id").alias("p"), "x", "y")
    both = edges.union(edges.select("b", "a")).toDF("p", "q")
    around = both.join(place, "p").join(nodes.select(F.col("node_id").alias("q"), F.col("x").alias("qx"), F.col("y").alias("qy")), "q")
    around = around.select("p", "q", F.atan2(F.col("qy") - F.col("y"), F.col("qx") - F.col("x")).alias("angle"))
    w = Window.partitionBy("p").orderBy("angle", "q")
    fan = around.select("p", "q", "angle", F.coalesce(F.lead("q").over(w), F.first("q").over(w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))).alias("r"), F.coalesce(F.lead("angle").over(w), F.first("angle").over(w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)) + 2 * 3.141592653589793).alias("next"))
    fan = fan.where((F.col("next") - F.col("angle") < 3.141592653589793) & (F.col("q") != F.col("r")))
    closed = fan.select("p", F.least("q", "r").alias("a"), F.greatest("q", "r").alias("b")).join(edges.toDF("a", "b"), ["a", "b"], "left_semi")
    return closed.select(F.array_sort(F.array("p", "a", "b")).alias("f")).select(F.col("f")[0].alias("a"), F.col("f")[1].alias("b"), F.col("f")[2].alias("c")).distinct()


def from_finest(faces: DataFrame, where: DataFrame) -> DataFrame:
    """Exact: the finest faces with each corner replaced by the cut's node above it (``where``: leaf,
    rep); those whose corners stay three."""
    for k in "abc":
        faces = faces.join(where.select(F.col("leaf").alias(k), F.col("rep").alias(f"r{k}")), k)
    three = faces.where("ra <> rb AND rb <> rc AND ra <> rc").select(F.array_sort(F.array("ra", "rb", "rc")).alias("f"))
    return three.select(F.col("f")[0].alias("a"), F.col("f")[1].alias("b"), F.col("f")[2].alias("c")).distinct()
