"""Variable-capacity best-fit packing of documents into training sequences.

Documents are cut into pieces no longer than the largest permitted length. Pieces are dealt over
shards by a hash, as many shards as keep the pieces of one bounded, however long documents are; each
shard is packed on its own, longest piece first: a piece goes into the open bin that it leaves
fullest; if none has room, a bin opens at the permitted length whose cost for each unit that it is
expected to hold is least (the pieces still to come bound what it can hold). At last every bin
shrinks to the smallest permitted length that holds its contents. A shard ends with few bins that
aren't full, so many pieces a shard keep the loss of sharding small.

Length is in tokens: UTF-8 bytes plus one end mark by default, or any column. A null text is one end
mark. Rows with null ids are packed like others; repeated rows are packed each. Pieces of equal length
are taken by id, then piece. An empty table gives an empty one.
"""

from __future__ import annotations

import bisect
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

CAPACITIES = (2048, 4096, 8192, 16384)
SHARD_PIECES = 50_000


def cost(capacity: int, fixed: float = 128.0, quadratic: float = 1 / 65536) -> float:
    """What a sequence costs: a fixed part, its length, and attention's square."""
    return fixed + capacity + quadratic * capacity * capacity


@dataclass
class Bin:
    number: int
    capacity: int
    used: int = 0


def pack(lengths: list[int], capacities: tuple[int, ...] = CAPACITIES) -> tuple[list[int], list[int], list[int]]:
    """Bins, offsets (aligned with ``lengths``) and the bins' final capacities.

    Open bins stand in a sorted list of (room, number); the first with room enough is the fullest."""
    caps = sorted(capacities)
    order = sorted(range(len(lengths)), key=lambda i: -lengths[i])
    where, offset = [0] * len(lengths), [0] * len(lengths)
    bins: list[Bin] = []
    rooms: list[tuple[int, int]] = []
    rest = sum(lengths)
    for i in order:
        need = lengths[i]
        at = bisect.bisect_left(rooms, (need, -1))
        if at < len(rooms):
            _, number = rooms.pop(at)
            chosen = bins[number]
        else:
            fits = [c for c in caps if c >= need]
            chosen = Bin(len(bins), min(fits, key=lambda c: (cost(c) / min(c, rest), c)))
            bins.append(chosen)
        where[i], offset[i] = chosen.number, chosen.used
        chosen.used += need
        rest -= need
        if room := chosen.capacity - chosen.used:
            bisect.insort(rooms, (room, chosen.number))
    return where, offset, [caps[bisect.bisect_left(caps, b.used)] for b in bins]


def pieces(docs: DataFrame, length: Column | None = None, largest: int = CAPACITIES[-1]) -> DataFrame:
    """doc_id, piece, start, length: documents cut at the largest permitted length."""
    units = (F.coalesce(F.octet_length("text"), F.lit(0)) + 1 if length is None else length).cast("long")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.greatest(units, F.lit(1).cast("long")).alias("units"))
    rows = rows.select("doc_id", "units", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("units") - 1) / largest))).alias("piece"))
    start = F.col("piece") * largest
    return rows.select("doc_id", "piece", start.alias("start"), F.least(F.lit(largest).cast("long"), F.col("units") - start).alias("length"))


def pack_documents(docs: DataFrame, length: Column | None = None, capacities: tuple[int, ...] = CAPACITIES, shard_pieces: int = SHARD_PIECES) -> DataFrame:
    """doc_id, piece, start, length, shard, bin, offset, capacity: one shuffle of ids and lengths."""
    spark = docs.sparkSession
    if "text" in docs.columns and length is None:
        docs = docs.select("doc_id", "text")
    rows = pieces(docs, length, max(capacities))
    n = max(1, -(-(rows.agg(F.count("*")).first()[0]) // shard_pieces))
    # Equal pieces of a repeated or null id are told apart by their partition and a number in it, so that
    # a hot id is spread like others. Which of them gets which number makes no difference.
    same = rows.groupBy("doc_id", "piece", "start", "length", F.spark_partition_id().alias("part")).agg(F.count("*").alias("times"))
    blocks = same.withColumn("block", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("times") - 1) / 4096))))
    each = blocks.withColumn("copy", F.explode(F.sequence(F.col("block") * 4096 + 1, F.least("times", (F.col("block") + 1) * 4096))))
    dealt = each.select("doc_id", "piece", "start", "length", F.when(F.col("times") == 1, F.pmod(F.xxhash64("doc_id", "piece", "length"), F.lit(n))).otherwise(F.pmod(F.xxhash64("doc_id", "piece", "length", "part", "copy"), F.lit(n))).cast("int").alias("shard"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, list] = {}

        def flush() -> pa.RecordBatch:
            where, offset, caps = pack(held["length"], capacities)
            out = [pa.array(held[k], t) for k, t in (("doc_id", pa.int64()), ("piece", pa.int64()), ("start", pa.int64()), ("length", pa.int64()), ("shard", pa.int32()))]
            out += [pa.array(where, pa.int64()), pa.array(offset, pa.int64()), pa.array([caps[b] for b in where], pa.int64())]
            return pa.RecordBatch.from_arrays(out, names=["doc_id", "piece", "start", "length", "shard", "bin", "offset", "capacity"])

        names = ("doc_id", "piece", "start", "length", "shard")
        for batch in batches:
            rows = zip(*(c.to_pylist() for c in batch.columns), strict=True)
            for row in rows:
                if held and held["shard"][-1] != row[4]:
                    yield flush()
                    held = {}
                if not held:
                    held = {k: [] for k in names}
                for k, v in zip(names, row, strict=True):
                    held[k].append(v)
        if held:
            yield flush()

    # A task gets whole shards, each in a fixed order, whatever the partitioning was.
    parts = max(1, min(n, 4 * int(spark.conf.get("spark.sql.shuffle.partitions"))))
    return dealt.repartition(parts, "shard").sortWithinPartitions("shard", F.desc("length"), "doc_id", "piece").mapInArrow(run, "doc_id long, piece long, start long, length long, shard int, bin long, offset long, capacity long")
