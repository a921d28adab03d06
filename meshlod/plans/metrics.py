"""Measures of cost and accuracy."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def page_accesses(touched: DataFrame) -> DataFrame:
    """qid, index_pages, data_pages: pages touched by all boxes of a query; each box searches anew."""
    return touched.groupBy("qid").agg(F.count_if(F.col("level") > 0).alias("index_pages"), F.count_if(F.col("level") == 0).alias("data_pages"))


def fetched_pages(rows: DataFrame, packed: DataFrame, fetch: str = "part") -> DataFrame:
    """qid, data_pages of rows fetched by id: distinct pages of each fetch."""
    return rows.select("qid", "node_id", fetch).join(packed.select("node_id", "page_id"), "node_id").groupBy("qid").agg(F.countDistinct(fetch, "page_id").alias("data_pages"))


def rows(fetched: DataFrame, kept: DataFrame) -> DataFrame:
    read = fetched.groupBy("qid").agg(F.count("*").alias("rows_read"))
    return read.join(kept.groupBy("qid").agg(F.count("*").alias("rows_kept")), "qid", "left").select("qid", "rows_read", F.coalesce("rows_kept", F.lit(0).cast("long")).alias("rows_kept"))


def volume(boxes: DataFrame, *by: str) -> DataFrame:
    return boxes.groupBy("qid", *by).agg(F.sum((F.col("bx1") - F.col("bx0")) * (F.col("by1") - F.col("by0")) * (F.col("be1") - F.col("be0"))).alias("volume"))


def degree(edges: DataFrame) -> DataFrame:
    """Mean number of neighbours at one level: nodes and entries, whose ratio it is."""
    each = edges.select(F.explode(F.array("a", "b")).alias("n")).groupBy("n").agg(F.count("*").alias("deg"))
    return each.agg(F.count("*").alias("nodes"), F.sum("deg").alias("entries"), F.max("deg").alias("most"))


def agreement(got: DataFrame, exact: DataFrame, keys: list[str]) -> DataFrame:
    """missing, extra, both: rows of two cuts compared."""
    a, b = got.select(*keys).distinct().withColumn("g", F.lit(1)), exact.select(*keys).distinct().withColumn("e", F.lit(1))
    return a.join(b, keys, "full").agg(F.count_if(F.expr("g IS NULL")).alias("missing"), F.count_if(F.expr("e IS NULL")).alias("extra"), F.count_if(F.expr("g IS NOT NULL AND e IS NOT NULL")).alias("both"))


def surface_error(points: DataFrame, cut: DataFrame) -> DataFrame:
    """worst, total_gap, n of a whole-terrain cut against the finest heights: each leaf against the
    node that stands for it (label containment by an as-of lookup). ``points``: node_id, z, enter."""
    from ..operators.refine import representatives

    active = cut.select(F.lit(0).alias("qid"), "node_id", "enter", "leave", "z")
    rep = representatives(points.select(F.lit(0).alias("qid"), "enter"), active)
    pairs = points.join(rep, "enter").join(active.select(F.col("node_id").alias("rep"), F.col("z").alias("zr")), "rep")
    return pairs.agg(F.max(F.abs(F.col("z") - F.col("zr"))).alias("worst"), F.count("*").alias("n"))


def spark_stats(df: DataFrame) -> dict[str, int]:
    """What Spark itself says of a plan: files that rows come from, exchanges, scans with pushed filters."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    return {"files": df.select(F.input_file_name().alias("file")).distinct().count(), "exchanges": plan.count("Exchange "), "broadcasts": plan.count("BroadcastExchange"), "pushed": plan.count("PushedFilters: [") - plan.count("PushedFilters: []")}
