"""Streaming queries beside their batch twins in SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import read_table, scratch
from . import stream

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
_SUMS = "count(*) AS n, CAST(sum(CAST(ROUND(value * 100) AS BIGINT)) AS BIGINT) AS sz FROM events"


def query(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return put


@query("stream_tumbling", f"SELECT epoch_us(date_trunc('day', ts)) AS start, CAST(user_id % 8 AS INTEGER) AS gy, {_SUMS} GROUP BY ALL")
def _(spark, sf_dir):
    return stream.run(stream.surface(stream.closed(spark, stream.staged(spark, sf_dir)))).where("gy >= 0 AND n > 0")


@query("stream_sliding", "SELECT start, CAST(user_id % 8 AS INTEGER) AS gy, count(*) AS n, CAST(sum(CAST(ROUND(value * 100) AS BIGINT)) AS BIGINT) AS sz FROM (SELECT *, unnest([epoch_us(ts) // 21600000000 * 21600000000 - k * 21600000000 for k in [0, 1, 2, 3]]) AS start FROM events) GROUP BY ALL")
def _(spark, sf_dir):
    return stream.run(stream.surface(stream.closed(spark, stream.staged(spark, sf_dir)), "1 day", "6 hours")).where("gy >= 0")


@query("stream_session", "SELECT epoch_us(min(ts)) AS start, user_id, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s")
def _(spark, sf_dir):
    return stream.run(stream.sessions(stream.closed(spark, stream.staged(spark, sf_dir)))).where("user_id >= 0")


_LATE = """WITH e AS (SELECT *, event_id * 4 // (SELECT max(event_id) + 1 FROM events) AS part FROM events),
f AS (SELECT ts, least(3, part + CASE WHEN event_id % 10 = 0 THEN 2 ELSE 0 END) AS file FROM e),
m AS (SELECT k, (SELECT max(ts) FROM f WHERE file <= k - 2) AS mark FROM range(4) AS r(k))
SELECT CAST(count(*) FILTER (mark IS NULL OR date_trunc('hour', ts) + INTERVAL 1 HOUR > mark) AS BIGINT) AS kept, count(*) AS sent, count(*) FILTER (mark IS NULL OR date_trunc('hour', ts) + INTERVAL 1 HOUR > mark) < count(*) AS some_late FROM f JOIN m ON m.k = f.file"""


@query("stream_late", _LATE)
def _(spark, sf_dir):
    """Rows behind the watermark are dropped: how many of all arrive, in one-hour windows, no delay."""
    got = stream.run(stream.surface(stream.closed(spark, stream.staged(spark, sf_dir, late=True)), "1 hour", None, "0 seconds")).where("gy >= 0")
    return got.agg(F.sum("n").alias("kept")).crossJoin(read_table(spark, sf_dir, "events").agg(F.count("*").alias("sent"))).select("kept", "sent", (F.col("kept") < F.col("sent")).alias("some_late"))


@query("stream_cells", f"SELECT CAST(user_id % 8 AS INTEGER) AS gy, {_SUMS} GROUP BY ALL")
def _(spark, sf_dir):
    """Running sums of cells, upserted batch by batch."""
    df = stream.cells(stream.source(spark, stream.staged(spark, sf_dir))).groupBy("gy").agg(F.count("*").alias("n"), F.sum("cents").alias("sz"))
    return stream.run_batches(df, ["gy"])


@query("stream_last_value", "SELECT gy, max(event_id) AS event_id, arg_max(cents, event_id) AS cents FROM (SELECT CAST(user_id % 8 AS INTEGER) AS gy, event_id, CAST(ROUND(value * 100) AS BIGINT) AS cents FROM events) GROUP BY gy")
def _(spark, sf_dir):
    return stream.run_batches(stream.last_values(stream.source(spark, stream.staged(spark, sf_dir))), ["gy"])


@query("stream_join_tiles", "SELECT n_name, count(*) AS n FROM events JOIN nation ON n_nationkey = user_id % 25 GROUP BY n_name")
def _(spark, sf_dir):
    nation = read_table(spark, sf_dir, "nation").select("n_nationkey", "n_name")
    df = stream.source(spark, stream.staged(spark, sf_dir)).join(F.broadcast(nation), F.expr("n_nationkey = user_id % 25")).groupBy("n_name").agg(F.count("*").alias("n"))
    return stream.run_batches(df, ["n_name"])


@query("stream_dedup", "SELECT event_id FROM events")
def _(spark, sf_dir):
    path = stream.staged(spark, sf_dir)
    src = stream.source(spark, path)
    return stream.run(stream.deduplicated(src.union(src)).select("event_id"))


@query("stream_interval_join", "SELECT a.event_id AS click_id, b.event_id AS buy_id FROM events AS a JOIN events AS b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def _(spark, sf_dir):
    return stream.run(stream.followed(stream.source(spark, stream.staged(spark, sf_dir))))


@query("stream_dirty_tiles", "SELECT DISTINCT CAST((user_id % 8) // 4 AS INTEGER) AS tile FROM events")
def _(spark, sf_dir):
    """Tiles that batches touch; each is counted anew as its batch comes."""
    out = scratch(spark, "recounted")

    def rebuild(batch: DataFrame, tiles: DataFrame, number: int) -> None:
        stream.cells(batch).select(F.expr("gy DIV 4").alias("tile")).join(tiles, "tile", "left_semi").groupBy("tile").agg(F.count("*").alias("n")).write.mode("overwrite").parquet(f"{out}/b={number}")

    named = stream.dirty_tiles(stream.source(spark, stream.staged(spark, sf_dir)), rebuild)
    counted = spark.read.parquet(out).select(F.col("tile").cast("int").alias("tile")).distinct()
    return named.select(F.col("tile").cast("int").alias("tile")).distinct().join(counted, "tile")


@query(
    "stream_maintained_mesh",
    """WITH cel AS (SELECT CAST(hour(ts) * 8 // 24 AS INTEGER) AS gx, CAST(user_id % 8 AS INTEGER) AS gy, count(*) AS n, CAST(sum(CAST(ROUND(value * 100) AS BIGINT)) AS BIGINT) AS sz FROM events GROUP BY ALL),
nod AS (SELECT CAST(t AS INTEGER) AS t, gx >> CAST((t + 1) // 2 AS INTEGER) AS col, gy >> CAST(t // 2 AS INTEGER) AS row, CAST(sum(n) AS BIGINT) AS n, CAST(sum(sz) AS BIGINT) AS sz FROM cel, range(7) AS l(t) GROUP BY ALL),
err AS (SELECT t + 1 AS t, CASE WHEN t % 2 = 0 THEN col >> 1 ELSE col END AS col, CASE WHEN t % 2 = 1 THEN row >> 1 ELSE row END AS row, max(sz / n) - min(sz / n) AS e FROM nod WHERE t < 6 GROUP BY ALL)
SELECT nod.t, nod.col, nod.row, n, sz, COALESCE(e, 0.0) AS raw_err FROM nod LEFT JOIN err ON err.t = nod.t AND err.col = nod.col AND err.row = nod.row""",
)
def _(spark, sf_dir):
    """The tree of a surface that a stream keeps up to date tile by tile, against the tree of all events."""
    out = scratch(spark, "maintained")
    stream.maintain(stream.source(spark, stream.staged(spark, sf_dir)), out)
    return stream.maintained(spark, out)
