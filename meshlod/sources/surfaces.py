"""Height-field surfaces out of ordinary tables.

All arithmetic stays in whole numbers until one last division, so that any engine gets the same
doubles: money as cents, time as microseconds, cell numbers by integer division.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import read_table
from ..schemas import ROW


@dataclass(frozen=True)
class Source:
    table: str
    x: str
    y: str
    z: str
    id: str | None


def _micros(c: str) -> str:
    return f"unix_micros(CAST({c} AS TIMESTAMP))"


def _cents(c: str, scale: int = 100) -> str:
    return f"CAST(ROUND({c} * {scale}) AS BIGINT)"


SOURCES = {
    "grid_line": Source("lineitem", _micros("l_shipdate"), "l_partkey", _cents("l_extendedprice"), None),
    "grid_event": Source("events", _micros("ts"), "user_id", _cents("value"), "event_id"),
    "grid_order": Source("orders", _micros("o_orderdate"), "o_custkey", _cents("o_totalprice"), "o_orderkey"),
    "scatter_emb": Source("embeddings", _cents("embedding[0]", 1_000_000), _cents("embedding[1]", 1_000_000), _cents("embedding[2]", 1_000_000), "vec_id"),
    "part_sheet": Source("part", "p_partkey", "CAST(p_size AS BIGINT)", _cents("p_retailprice"), "p_partkey"),
}


def raw_points(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """pid, px, py, pz as bigint; rows with a null coordinate are no points."""
    s = SOURCES[name.replace("scatter_order", "grid_order").replace("scatter_event", "grid_event")]
    pid = f"CAST({s.id} AS BIGINT)" if s.id else "CAST(NULL AS BIGINT)"
    return read_table(spark, sf_dir, s.table).selectExpr(f"{pid} AS pid", f"CAST({s.x} AS BIGINT) AS px", f"CAST({s.y} AS BIGINT) AS py", f"{s.z} AS pz").where("px IS NOT NULL AND py IS NOT NULL AND pz IS NOT NULL")


def with_cells(points: DataFrame, side: int) -> DataFrame:
    """Cell numbers gx, gy: the bounds come from one aggregate of one row, joined by broadcast."""
    bounds = points.agg(F.min("px").alias("x_min"), F.max("px").alias("x_max"), F.min("py").alias("y_min"), F.max("py").alias("y_max"))
    rows = points.join(F.broadcast(bounds))

    def cell(v: str, lo: str, hi: str) -> Column:
        return F.expr(f"CAST(({v} - {lo}) * {side} DIV ({hi} - {lo} + 1) AS INT)")

    return rows.withColumn("gx", cell("px", "x_min", "x_max")).withColumn("gy", cell("py", "y_min", "y_max")).drop("x_min", "x_max", "y_min", "y_max")


def fill(cells: DataFrame, side: int) -> DataFrame:
    """All side x side cells; an empty one gets the mean height of all rows, rounded down, and weight 1."""
    spark = cells.sparkSession
    frame = spark.range(side * side).selectExpr(f"CAST(id % {side} AS INT) AS gx", f"CAST(id DIV {side} AS INT) AS gy")
    mean = cells.agg(F.expr("COALESCE(SUM(sz) DIV SUM(n), 0)").alias("mean_z"))
    full = frame.join(cells, ["gx", "gy"], "left").join(F.broadcast(mean))
    n = F.coalesce("n", F.lit(1).cast("long"))
    full = full.select("gx", "gy", n.alias("n"), F.coalesce("sz", "mean_z").alias("sz"), F.col("n").isNull().alias("imputed"))
    return full.select(
        (F.col("gy").cast("long") * ROW + F.col("gx")).alias("node_id"), "gx", "gy", F.col("gx").cast("double").alias("x"), F.col("gy").cast("double").alias("y"), (F.col("sz") / F.col("n")).alias("z"),
        (F.col("gx") * F.col("n")).cast("long").alias("sx"), (F.col("gy") * F.col("n")).cast("long").alias("sy"), "sz", "n", "imputed",
    )


def grid(spark: SparkSession, sf_dir: str, name: str = "grid_line", side: int = 32) -> DataFrame:
    """Regular surface: one point a cell at the cell's place, its height the mean over the cell's rows."""
    cells = with_cells(raw_points(spark, sf_dir, name), side).groupBy("gx", "gy").agg(F.sum("pz").alias("sz"), F.count("*").alias("n"))
    return fill(cells, side)


def scatter(spark: SparkSession, sf_dir: str, name: str = "scatter_order", side: int = 32) -> DataFrame:
    """Irregular surface: the row with the least id stands for its cell, at its own place."""
    rows = with_cells(raw_points(spark, sf_dir, name), side)
    best = rows.groupBy("gx", "gy").agg(F.min(F.struct("pid", "px", "py", "pz")).alias("r"))
    return best.select(
        (F.col("gy").cast("long") * ROW + F.col("gx")).alias("node_id"), "gx", "gy", F.col("r.px").cast("double").alias("x"), F.col("r.py").cast("double").alias("y"), F.col("r.pz").cast("double").alias("z"),
        F.col("r.px").alias("sx"), F.col("r.py").alias("sy"), F.col("r.pz").alias("sz"), F.lit(1).cast("long").alias("n"), F.lit(False).alias("imputed"),
    )


def versions(spark: SparkSession, sf_dir: str, side: int = 8, days: int = 7) -> DataFrame:
    """One event surface for each week of capture: version, gx, gy, sz, n."""
    rows = with_cells(raw_points(spark, sf_dir, "grid_event"), side)
    start = rows.agg(F.min("px").alias("t0"))
    return rows.join(F.broadcast(start)).withColumn("version", F.expr(f"CAST((px - t0) DIV {days * 86_400_000_000} AS INT)")).groupBy("version", "gx", "gy").agg(F.sum("pz").alias("sz"), F.count("*").alias("n"))


def fill_versions(cells: DataFrame, side: int) -> DataFrame:
    """All cells of every version; an empty one gets the mean height of its version, rounded down, and weight 1."""
    spark = cells.sparkSession
    frame = spark.range(side * side).selectExpr(f"CAST(id % {side} AS INT) AS gx", f"CAST(id DIV {side} AS INT) AS gy")
    mean = cells.groupBy("version").agg(F.expr("SUM(sz) DIV SUM(n)").alias("mean_z"))
    full = mean.join(F.broadcast(frame)).join(cells, ["version", "gx", "gy"], "left")
    n = F.coalesce("n", F.lit(1).cast("long"))
    full = full.select("version", "gx", "gy", n.alias("n"), F.coalesce("sz", "mean_z").alias("sz"))
    return full.select("version", "gx", "gy", (F.col("gx") * F.col("n")).cast("long").alias("sx"), (F.col("gy") * F.col("n")).cast("long").alias("sy"), "sz", "n")
