"""Structured Streaming over the events: surfaces that follow their source.

Streams read Parquet files of a folder in the order of their names, ``availableNow``, and end in Parquet
tables with checkpoints in the shared folder, so a restart goes on where the last run stopped.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import materialize, read_table, scratch

EVENT = "event_id long, ts timestamp, user_id long, event_type string, cents long"


def staged(spark: SparkSession, sf_dir: str, files: int = 4, late: bool = False) -> str:
    """The events as a few files in time order; ``late`` moves every tenth row
    two files on: a batch drops what the watermark of the batch before the last had passed."""
    rows = read_table(spark, sf_dir, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", F.expr("CAST(ROUND(value * 100) AS BIGINT)").alias("cents"))
    n = rows.agg(F.max("event_id")).first()[0] + 1
    part = F.expr(f"event_id * {files} DIV {n}")
    if late:
        part = F.least(F.lit(files - 1), part + F.when(F.col("event_id") % 10 == 0, 2).otherwise(0))
    path = scratch(spark, "events")
    rows = rows.withColumn("file", part)
    for k in range(files):  # one file each, in the order in which the stream will meet them
        rows.where(F.col("file") == k).drop("file").coalesce(1).write.mode("append").parquet(f"{path}/{k:03d}")
    return path


def source(spark: SparkSession, path: str) -> DataFrame:
    return spark.readStream.schema(EVENT).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).option("latestFirst", False).parquet(path)


def run(df: DataFrame, mode: str = "append", out: str | None = None) -> DataFrame:
    """Run to the end of what there is; the sink's table."""
    spark = df.sparkSession
    out = out or scratch(spark, "sink")
    q = df.writeStream.format("parquet").outputMode(mode).option("path", out).option("checkpointLocation", out + "-checkpoint").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(df.schema).parquet(out)


def run_batches(df: DataFrame, keys: list[str], mode: str = "update") -> DataFrame:
    """Upsert by foreachBatch: every batch's rows are written under its number; the last one of a key
    counts. A repeated batch overwrites its own folder, so nothing doubles."""
    spark = df.sparkSession
    out = scratch(spark, "upserts")

    def put(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(f"{out}/b={number}")

    q = df.writeStream.foreachBatch(put).outputMode(mode).option("checkpointLocation", out + "-checkpoint").trigger(availableNow=True).start()
    q.awaitTermination()
    rows = spark.read.option("basePath", out).parquet(out).drop("b")
    values = [c for c in df.columns if c not in keys]
    return rows.groupBy(*keys).agg(F.max_by(F.struct(*values), "batch").alias("v")).select(*keys, "v.*")


def cells(df: DataFrame, side: int = 8) -> DataFrame:
    """Cell of an event by its user: the time axis is the window's."""
    return df.withColumn("gy", F.expr(f"CAST(user_id % {side} AS INT)"))


def surface(df: DataFrame, size: str = "1 day", slide: str | None = None, delay: str = "2 hours") -> DataFrame:
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return cells(df.withWatermark("ts", delay)).groupBy(w.alias("w"), "gy").agg(F.count("*").alias("n"), F.sum("cents").alias("sz")).select(F.expr("unix_micros(w.start)").alias("start"), "gy", "n", "sz")


def sessions(df: DataFrame, gap: str = "30 minutes", delay: str = "2 hours") -> DataFrame:
    return df.withWatermark("ts", delay).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.expr("unix_micros(w.start)").alias("start"), "user_id", "n")


def closed(spark: SparkSession, path: str) -> DataFrame:
    """The staged stream with one far later event behind it, which lets the watermark close all windows."""
    last = spark.read.schema(EVENT).option("recursiveFileLookup", True).parquet(path).agg(F.max("ts").alias("ts"))
    end = last.select(F.lit(-1).cast("long").alias("event_id"), (F.col("ts") + F.expr("INTERVAL 90 DAYS")).alias("ts"), F.lit(-1).cast("long").alias("user_id"), F.lit("end").alias("event_type"), F.lit(0).cast("long").alias("cents"))
    end.coalesce(1).write.parquet(f"{path}/zzz")
    return source(spark, path)


def last_values(df: DataFrame) -> DataFrame:
    """Per-cell last value, as state that a keyed function keeps between batches."""
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def step(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        best = state.get if state.exists else (-1, 0)
        for p in parts:
            row = p.loc[p["event_id"].idxmax()]
            if int(row["event_id"]) > best[0]:
                best = int(row["event_id"]), int(row["cents"])
        state.update(best)
        yield pd.DataFrame({"gy": [key[0]], "event_id": [best[0]], "cents": [best[1]]})

    return cells(df).select("gy", "event_id", "cents").groupBy("gy").applyInPandasWithState(step, "gy int, event_id long, cents long", "event_id long, cents long", "update", GroupStateTimeout.NoTimeout)


def deduplicated(df: DataFrame, delay: str = "2 hours") -> DataFrame:
    return df.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def followed(df: DataFrame, delay: str = "2 hours") -> DataFrame:
    """Purchases within an hour after a click of the same user: a stream-stream interval join."""
    click = df.where("event_type = 'click'").select(F.col("user_id").alias("u"), F.col("ts").alias("t0"), F.col("event_id").alias("click_id")).withWatermark("t0", delay)
    buy = df.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("t1"), F.col("event_id").alias("buy_id")).withWatermark("t1", delay)
    return click.join(buy, F.expr("u = user_id AND t1 > t0 AND t1 <= t0 + INTERVAL 1 HOUR")).select("click_id", "buy_id")


def dirty_tiles(df: DataFrame, rebuild, tile: int = 4) -> DataFrame:
    """Maintenance: each batch's cells name their tiles; ``rebuild(batch, tiles, number)`` redoes those."""
    spark = df.sparkSession
    out = scratch(spark, "dirty")

    def put(batch: DataFrame, number: int) -> None:
        tiles = materialize(cells(batch).select(F.expr(f"gy DIV {tile}").alias("tile")).distinct(), "dirty-tiles")
        rebuild(batch, tiles, number)
        tiles.withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(f"{out}/b={number}")

    q = df.writeStream.foreachBatch(put).option("checkpointLocation", out + "-checkpoint").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.option("basePath", out).parquet(out).select("tile", "batch")


# --- a mesh that follows its source -----------------------------------------------------------------


def grid_cells(df: DataFrame, side: int = 8) -> DataFrame:
    """gx, gy, n, sz: events by the hour of the day and the user."""
    rows = df.select(F.expr(f"CAST(HOUR(ts) * {side} DIV 24 AS INT)").alias("gx"), F.expr(f"CAST(user_id % {side} AS INT)").alias("gy"), "cents")
    return rows.groupBy("gx", "gy").agg(F.count("*").alias("n"), F.sum("cents").alias("sz"))


def _levels(leaves: DataFrame, low: int, top: int, by: tuple[str, ...] = ()) -> DataFrame:
    """t, col, row, n, sz, lo, hi of the schedule tree's nodes from level ``low`` to ``top`` over its nodes of
    level ``low`` (col, row, n, sz); lo and hi are the least and largest height of a node's children."""
    col = F.expr(f"SHIFTRIGHT(col, (t + 1) DIV 2 - {(low + 1) // 2})")
    row = F.expr(f"SHIFTRIGHT(row, t DIV 2 - {low // 2})")
    every = leaves.select(*by, "col", "row", "n", "sz").withColumn("t", F.explode(F.sequence(F.lit(low), F.lit(top))))
    nodes = every.select(*by, "t", col.alias("col"), row.alias("row"), "n", "sz").groupBy(*by, "t", "col", "row").agg(F.sum("n").alias("n"), F.sum("sz").alias("sz"))
    up_col, up_row = F.expr("IF(t % 2 = 0, SHIFTRIGHT(col, 1), col)"), F.expr("IF(t % 2 = 1, SHIFTRIGHT(row, 1), row)")
    z = F.col("sz") / F.col("n")
    kids = nodes.where(f"t < {top}").groupBy(*by, (F.col("t") + 1).alias("t"), up_col.alias("col"), up_row.alias("row")).agg(F.min(z).alias("lo"), F.max(z).alias("hi"))
    return nodes.join(kids, [*by, "t", "col", "row"], "left")


def maintain(df: DataFrame, out: str, side: int = 8, tile: int = 4) -> None:
    """Run the stream to its end, keeping below ``out`` the sums of cells that each batch brought and the nodes of
    each tile that it touched. A tile is rebuilt from the sums of all batches so far, which are read for
    its cells only. Batches write folders of their own number, so a repeated batch replaces itself."""
    spark = df.sparkSession
    levels = 2 * (tile.bit_length() - 1)
    schema = "gx int, gy int, n long, sz long, tx int, ty int"

    def put(batch: DataFrame, number: int) -> None:
        own = grid_cells(batch, side).withColumn("tx", F.expr(f"CAST(gx DIV {tile} AS INT)")).withColumn("ty", F.expr(f"CAST(gy DIV {tile} AS INT)"))
        own.write.mode("overwrite").parquet(f"{out}/cells/b={number}")
        dirty = spark.read.schema(schema).parquet(f"{out}/cells/b={number}").select("tx", "ty").distinct()
        past = spark.read.schema(schema + ", b int").option("basePath", f"{out}/cells").parquet(f"{out}/cells").where(F.col("b") <= number)
        now = past.join(F.broadcast(dirty), ["tx", "ty"], "left_semi").groupBy("tx", "ty", "gx", "gy").agg(F.sum("n").alias("n"), F.sum("sz").alias("sz"))
        nodes = _levels(now.withColumnRenamed("gx", "col").withColumnRenamed("gy", "row"), 0, levels, ("tx", "ty"))
        nodes.write.mode("overwrite").parquet(f"{out}/tiles/b={number}")

    q = df.writeStream.foreachBatch(put).option("checkpointLocation", f"{out}/checkpoint").trigger(availableNow=True).start()
    q.awaitTermination()


def maintained(spark: SparkSession, out: str, side: int = 8, tile: int = 4) -> DataFrame:
    """t, col, row, n, sz, raw_err of the whole tree: the last build of each tile, and the levels above over the
    tiles' roots."""
    low, top = 2 * (tile.bit_length() - 1), 2 * (side.bit_length() - 1)
    rows = spark.read.option("basePath", f"{out}/tiles").parquet(f"{out}/tiles")
    last = rows.groupBy("tx", "ty").agg(F.max("b").alias("b"))
    inner = rows.join(F.broadcast(last), ["tx", "ty", "b"], "left_semi").drop("tx", "ty", "b")
    above = _levels(inner.where(f"t = {low}"), low, top).where(f"t > {low}")
    every = inner.unionByName(above)
    return every.select("t", "col", "row", "n", "sz", F.coalesce(F.col("hi") - F.col("lo"), F.lit(0.0)).alias("raw_err"))
