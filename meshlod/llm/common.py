"""Small helpers that the text operators share."""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def id_text(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Only the two columns an operator reads, under fixed names: extra columns, whatever
    they are called, can't clash, and the Parquet scan reads no more than these."""
    return docs.select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), F.col(f"`{text_col}`").cast("string").alias("text"))


def utf8(column: pa.Array) -> list[bytes | None]:
    """The strings of an Arrow column as UTF-8 bytes, without decoding them."""
    kind = pa.large_binary() if pa.types.is_large_string(column.type) else pa.binary()
    return column.cast(kind).to_pylist()


def map_documents(docs: DataFrame, fn: Callable[[list], dict[str, list]], schema: str, step: int = 1024, **columns: str) -> DataFrame:
    """``fn`` gets at most ``step`` texts of a batch and returns the columns beside ``doc_id``; one row per
    document comes out, in one narrow Arrow pass (no shuffle, memory bounded by a batch)."""
    spark_schema = T._parse_datatype_string("doc_id long, " + schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark.sql.pandas.types import to_arrow_schema

        arrow = to_arrow_schema(spark_schema)
        for batch in (b.slice(k, step) for b in batches for k in range(0, b.num_rows, step)):
            got = fn(batch.column(1).to_pylist())
            yield pa.RecordBatch.from_arrays([batch.column(0)] + [pa.array(got[f.name], f.type) for f in list(arrow)[1:]], schema=arrow)

    return id_text(docs, **columns).mapInArrow(run, spark_schema)


def rewrite_documents(docs: DataFrame, fn: Callable[[list], list], text_col: str = "text", length_col: str = "n_chars", step: int = 1024) -> DataFrame:
    """Replace the texts of ``docs``; ``fn`` returns a text, None (a null text) or ``DROP`` for each.
    All columns stay; ``n_chars`` follows a changed text where the table has it."""
    schema = docs.schema
    names = docs.columns
    at = names.index(text_col)
    length_at = names.index(length_col) if length_col in names else -1

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (b.slice(k, step) for b in batches for k in range(0, b.num_rows, step)):
            old = batch.column(at).to_pylist()
            new = fn(old)
            keep = pa.array([x is not DROP for x in new])
            columns = list(batch.columns)
            columns[at] = pa.array([None if x is DROP else x for x in new], columns[at].type)
            if length_at >= 0:
                was = columns[length_at].to_pylist()
                columns[length_at] = pa.array([n if a == b or b is DROP else len(b or "") for n, a, b in zip(was, old, new, strict=True)], columns[length_at].type)
            yield pa.RecordBatch.from_arrays(columns, schema=batch.schema).filter(keep)

    return docs.mapInArrow(run, schema)


class _Drop:
    def __reduce__(self):
        return "DROP"


DROP = _Drop()


def open_fs(uri: str) -> tuple[pafs.FileSystem, str]:
    """The file system of a URI (local, HDFS or an object store that pyarrow knows) and the path in it."""
    if uri.startswith("file:/"):
        return pafs.LocalFileSystem(), "/" + uri[5:].lstrip("/")
    return pafs.FileSystem.from_uri(uri)


def crc_bucket(doc_id: int, n: int = 5) -> int:
    return zlib.crc32(str(doc_id).encode()) % n


def broadcast_if_small(df: DataFrame, rows: int = 1_000_000) -> DataFrame:
    """``df`` with a broadcast hint if it has at most ``rows`` narrow rows; else as it is, and Spark
    shuffles. Counting stops one row beyond the bound."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df
