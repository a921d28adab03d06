"""Token ids as seekable zstandard shards.

A shard is a row of independent zstandard frames, each with its content checksum, then one
skippable frame with the document index, then a seek table in the public seekable layout
(compressed size, decompressed size and the low half of XXH64 for each frame). Any zstandard
tool reads the ids; a reader that wants one document reads the table and decompresses only the
frames which hold it. Frames end at document ends unless a document is larger than a frame.

The texts move once, to ranges of ids, as many as their bytes need; rows of one id, null or repeated, are
ranged by a hash of the text and, where even that is the same, by where they come from, so no id is too
large for a task. The manifest, a row for each shard, has the bounds of its ids.
"""

from __future__ import annotations

import re
import struct
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import scratch
from .common import id_text, open_fs

# Fixed values of the public frame formats.
SKIPPABLE_INDEX = 0x184D2A50
SKIPPABLE_SEEK = 0x184D2A5E
SEEK_MAGIC = 0x8F92EAB1
CHECKSUM_FLAG = 0x80
SHARD_BYTES = 1 << 28  # of text

_BEYOND_LATIN = re.compile("[\u0250-\U0010ffff]")
_ENCODERS: dict[tuple, "WordCache"] = {}


class WordCache:
    """Ids of each blank-separated chunk, as little-endian bytes, encoded by the library when first
    met. The tokenizer's pre-tokens never hold a blank or a line feed, so the chunks of a text
    encode to what the whole text encodes to.

    Plain words (lower-case Latin letters) of a batch are encoded together by the library's BPE model
    without its normaliser, which has nothing to do there; tokens that end a word cut the ids apart.
    Signs behind a plain word are a pre-token of their own, unless an apostrophe or an angle bracket,
    which contractions and special tokens begin with, is among them. Other chunks go through the whole
    tokenizer. The cache has two generations of ``limit`` chunks; what is met again moves to the younger
    one, and the elder is dropped when that is full."""

    def __init__(self, path: str, width: int, limit: int = 450_000):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer, pre_tokenizers

        self.library = Tokenizer.from_file(path)
        self.width, self.limit = width, limit
        self.bare = Tokenizer(self.library.model)
        self.bare.pre_tokenizer = pre_tokenizers.WhitespaceSplit()
        vocabulary = self.library.get_vocab()
        self.ends = np.zeros(max(vocabulary.values()) + 1, bool)
        self.ends[[i for t, i in vocabulary.items() if t.endswith("</w>")]] = True
        visible = _byte_letters()
        letters = [chr(c) for c in range(0x61, 0x250) if chr(c).isalpha() and chr(c).lower() == chr(c) and (c > 0xDE or c < 0x7B)]
        self.spelled = {ord(c): "".join(visible[b] for b in c.encode()) for c in letters}
        signs = re.escape("".join(chr(c) for c in range(0x21, 0x7F) if not chr(c).isalnum() and chr(c) not in "'<"))
        self.plain = re.compile(f"([{''.join(letters)}]+)([{signs}]*)")
        # Exact dictionaries: a set's difference with a dictionary of another class would run through all of it.
        self.known: dict[str, bytes] = {"": b""}
        self.elder: dict[str, bytes] = {}

    def raw(self, chunk: str) -> bytes:
        ids = self.library.encode_batch_fast([chunk], add_special_tokens=False)[0].ids
        return np.asarray(ids, f"<u{self.width}").tobytes()

    def learn(self, chunks: set[str]) -> None:
        """Encode those of a batch's chunks that are new."""
        if len(self.known) > self.limit:
            self.elder, self.known = self.known, {"": b""}
        known, elder, plain = self.known, self.elder, self.plain.fullmatch
        marked: list[tuple[str, str, str]] = []
        words: set[str] = set()
        for chunk in chunks.difference(known):
            if (ids := elder.get(chunk)) is not None:
                known[chunk] = ids
            elif m := plain(chunk):
                word, mark = m.groups()
                words.add(word)
                if mark:
                    marked.append((chunk, word, mark))
            else:
                known[chunk] = self.raw(chunk)
        todo = []
        for word in words.difference(known):
            if (ids := elder.get(word)) is not None:
                known[word] = ids
            else:
                todo.append(word)
        lines = [" ".join(todo[k : k + 256]).translate(self.spelled) for k in range(0, len(todo), 256)]
        at = 0
        for line in self.bare.encode_batch_fast(lines, add_special_tokens=False) if lines else ():
            ids = np.asarray(line.ids, f"<u{self.width}")
            data, begin = ids.tobytes(), 0
            for end in ((np.flatnonzero(self.ends[ids]) + 1) * self.width).tolist():
                known[todo[at]] = data[begin:end]
                begin, at = end, at + 1
        if at != len(todo):
            raise ValueError("a word's last token isn't marked as such in this vocabulary")
        for chunk, word, mark in marked:
            if (sign := known.get(mark)) is None:
                sign = known[mark] = self.raw(mark)
            known[chunk] = known[word] + sign

    def encode(self, texts: list) -> list[bytes]:
        split = []
        for text in texts:
            text = text or ""
            # ASCII and Latin letters have one lower case in both libraries; others are left to the tokenizer.
            if text.isascii() or not _BEYOND_LATIN.search(text):
                text = text.lower()
            split.append(text.replace("\n", " ").split(" "))
        self.learn(set().union(*split))
        get = self.known.__getitem__
        return [b"".join(map(get, chunks)) for chunks in split]


def _byte_letters() -> list[str]:
    """The visible letter by which byte-level vocabularies write each byte: printable Latin-1 bytes are
    themselves, the others follow from U+0100 on in their order."""
    own = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    rest = iter(range(0x100, 0x200))
    return [chr(b) if b in own else chr(next(rest)) for b in range(256)]


def encoder(path: str, width: int) -> WordCache:
    if (path, width) not in _ENCODERS:
        _ENCODERS[path, width] = WordCache(path, width)
    return _ENCODERS[path, width]


class ShardWriter:
    """Streams documents into one shard; holds one frame and the index."""

    def __init__(self, sink, width: int, frame_bytes: int = 1 << 18, level: int = 3):
        self.sink, self.width, self.frame_bytes = sink, width, frame_bytes
        self.packer = zstandard.ZstdCompressor(level=level, write_checksum=True, write_content_size=True)
        self.pending: list[bytes] = []
        self.held = 0
        self.table: list[tuple[int, int, int]] = []
        self.ids: list[int | None] = []
        self.counts: list[int] = []
        self.bytes = 0

    def _emit(self, data: bytes) -> None:
        frame = self.packer.compress(data)
        self.sink.write(frame)
        self.bytes += len(frame)
        self.table.append((len(frame), len(data), xxhash.xxh64_intdigest(data) & 0xFFFFFFFF))

    def flush(self) -> None:
        data = b"".join(self.pending)
        limit = 64 * self.frame_bytes
        for k in range(0, len(data), limit):
            self._emit(data[k : k + limit])
        self.pending, self.held = [], 0

    def add(self, doc_id: int | None, ids: bytes) -> None:
        if self.held and self.held + len(ids) > self.frame_bytes:
            self.flush()
        self.pending.append(ids)
        self.held += len(ids)
        self.ids.append(doc_id)
        self.counts.append(len(ids) // self.width)

    def close(self) -> None:
        self.flush()
        valid = np.array([x is not None for x in self.ids], "u1").tobytes()
        ids = np.array([x or 0 for x in self.ids], "<i8").tobytes()
        index = self.packer.compress(struct.pack("<BQ", self.width, len(self.ids)) + valid + ids + np.array(self.counts, "<u8").tobytes())
        frame = struct.pack("<II", SKIPPABLE_INDEX, len(index)) + index
        self.sink.write(frame)
        self.table.append((len(frame), 0, 0))
        rows = b"".join(struct.pack("<III", *x) for x in self.table)
        tail = rows + struct.pack("<IBI", len(self.table), CHECKSUM_FLAG, SEEK_MAGIC)
        self.sink.write(struct.pack("<II", SKIPPABLE_SEEK, len(tail)) + tail)
        self.bytes += len(frame) + 8 + len(tail)


class ShardReader:
    """Random and sequential access to the documents of one shard."""

    def __init__(self, source, size: int):
        self.source = source
        source.seek(size - 9)
        n, flags, magic = struct.unpack("<IBI", source.read(9))
        if magic != SEEK_MAGIC or flags != CHECKSUM_FLAG:
            raise ValueError("not a seekable shard")
        source.seek(size - 9 - 12 * n)
        self.table = np.frombuffer(source.read(12 * n), "<u4").reshape(n, 3).astype("i8")
        self.at = np.concatenate([[0], np.cumsum(self.table[:, 0])])
        self.begin = np.concatenate([[0], np.cumsum(self.table[:, 1])])
        source.seek(int(self.at[n - 1]) + 8)
        self.unpacker = zstandard.ZstdDecompressor()
        index = self.unpacker.decompress(source.read(int(self.table[n - 1, 0]) - 8))
        self.width, docs = struct.unpack_from("<BQ", index)
        body = memoryview(index)[9:]
        self.valid = np.frombuffer(body[:docs], "u1")
        self.ids = np.frombuffer(body[docs : 9 * docs], "<i8")
        self.counts = np.frombuffer(body[9 * docs :], "<u8").astype("i8")
        self.ends = np.cumsum(self.counts)
        self.last: tuple[int, bytes] = (-1, b"")

    def places(self, doc_id: int) -> range:
        """Which documents have an id: those without one come first, the others in order."""
        none = len(self.ids) - int(self.valid.sum())
        begin, end = (none + int(np.searchsorted(self.ids[none:], doc_id, side)) for side in ("left", "right"))
        return range(begin, end)

    def frame(self, k: int) -> bytes:
        self.source.seek(int(self.at[k]))
        data = self.unpacker.decompress(self.source.read(int(self.table[k, 0])), max_output_size=int(self.table[k, 1]))
        if len(data) != self.table[k, 1] or xxhash.xxh64_intdigest(data) & 0xFFFFFFFF != self.table[k, 2]:
            raise ValueError(f"frame {k} is damaged")
        return data

    def tokens(self, i: int) -> np.ndarray:
        """The ids of the i-th document, from the frames which hold them; the last frame is kept."""
        end = int(self.ends[i]) * self.width
        begin = end - int(self.counts[i]) * self.width
        k = int(np.searchsorted(self.begin, begin, "right")) - 1
        out = []
        first = int(self.begin[k])
        while int(self.begin[k]) < end:
            if self.last[0] != k:
                self.last = k, self.frame(k)
            out.append(self.last[1])
            k += 1
        return np.frombuffer(b"".join(out), f"<u{self.width}")[(begin - first) // self.width : (end - first) // self.width]

    def documents(self) -> Iterator[tuple[int | None, np.ndarray]]:
        """All documents in order; every frame is decompressed once."""
        left, k = b"", 0
        for valid, doc_id, count in zip(self.valid.tolist(), self.ids.tolist(), self.counts.tolist(), strict=True):
            need = count * self.width
            parts, have = [left], len(left)
            while have < need:
                parts.append(self.frame(k))
                have += len(parts[-1])
                k += 1
            left = b"".join(parts) if len(parts) > 1 else left
            yield (doc_id if valid else None), np.frombuffer(left[:need], f"<u{self.width}")
            left = left[need:]


MANIFEST = "shard int, path string, docs long, tokens long, bytes long, first_token long, first_id long, last_id long"


def write_shards(docs: DataFrame, tokenizer_path: str, out: str, end_id: int = 2, vocabulary: int = 49_408, frame_bytes: int = 1 << 18, shard_bytes: int = SHARD_BYTES, **columns: str) -> DataFrame:
    """Encode ``docs`` into shards below ``out``, documents in ascending id order (null ids first,
    repeated ids by a hash of the text). Returns the manifest: shard, path, docs, tokens, bytes,
    first_token, first_id, last_id (null where no document of the shard has an id).

    A task writes a file of its own name and only the manifest of the attempt that succeeded names it, so
    lost executors and speculative copies do no harm. A null text counts as empty; an empty table gives
    an empty manifest; a very long text is one document of one shard, encoded as a whole.
    """
    spark = docs.sparkSession
    width = 2 if vocabulary <= 1 << 16 else 4
    rows = id_text(docs, **columns)
    size = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-size // shard_bytes))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        writer = None
        end = np.array([end_id], f"<u{width}").tobytes()
        fs, folder = open_fs(out)
        for batch in batches:
            if not batch.num_rows:
                continue
            if writer is None:
                fs.create_dir(folder, recursive=True)
                path = f"{folder}/shard-{TaskContext.get().partitionId():06d}-{uuid.uuid4().hex}.zst"
                sink = fs.open_output_stream(path, compression=None)
                writer = ShardWriter(sink, width, frame_bytes)
                encode = encoder(tokenizer_path, width).encode
            for part in (batch.slice(k, 256) for k in range(0, batch.num_rows, 256)):
                for doc_id, ids in zip(part.column(0).to_pylist(), encode(part.column(1).to_pylist()), strict=True):
                    writer.add(doc_id, ids + end)
        if writer is not None:
            writer.close()
            sink.close()
            named = [x for x in writer.ids if x is not None]
            row = [[TaskContext.get().partitionId()], [path.rsplit("/", 1)[1]], [len(writer.ids)], [sum(writer.counts)], [writer.bytes], [named[0] if named else None], [named[-1] if named else None]]
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(row, (pa.int32(), pa.string(), *[pa.int64()] * 5), strict=True)], names=["shard", "file", "docs", "tokens", "bytes", "first_id", "last_id"])

    keyed = rows.select("doc_id", "text", F.xxhash64("text").alias("place"), F.spark_partition_id().alias("origin"))
    ranged = keyed.repartitionByRange(parts, "doc_id", "place", "origin").sortWithinPartitions("doc_id", "place", "text")
    found = ranged.select("doc_id", "text").mapInArrow(run, "shard int, file string, docs long, tokens long, bytes long, first_id long, last_id long")
    manifest, first = [], 0
    for r in sorted(found.collect(), key=lambda r: r.shard):  # one row for each shard
        manifest.append((r.shard, f"{out}/{r.file}", r.docs, r.tokens, r.bytes, first, r.first_id, r.last_id))
        first += r.tokens
    return spark.createDataFrame(manifest, MANIFEST)


def read_documents(spark: SparkSession, manifest: DataFrame, wanted: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """doc_id and ``ids array<long>`` of the documents whose ids are in ``wanted``: the manifest, which is small,
    tells the shards; of those only the index and the frames that hold the documents are read."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        open_path, source, reader = None, None, None
        for batch in batches:
            for path, doc_id in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if path != open_path:
                    if source is not None:
                        source.close()
                    fs, name = open_fs(path)
                    source = fs.open_input_file(name)
                    open_path, reader = path, ShardReader(source, source.size())
                for i in reader.places(doc_id):
                    yield pa.RecordBatch.from_arrays([pa.array([doc_id], pa.int64()), pa.array([reader.tokens(i).tolist()], pa.list_(pa.int64()))], names=["doc_id", "ids"])
        if source is not None:
            source.close()

    ids = wanted.select(F.col(f"`{id_col}`").cast("long").alias("doc_id")).where("doc_id IS NOT NULL").distinct()
    spots = ids.join(F.broadcast(manifest.select("path", "first_id", "last_id")), F.expr("doc_id BETWEEN first_id AND last_id")).select("path", "doc_id")
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    return spots.repartitionByRange(parts, "path", "doc_id").sortWithinPartitions("path", "doc_id").mapInArrow(run, "doc_id long, ids array<long>")


def read_shards(spark: SparkSession, manifest: DataFrame, digest: bool = False) -> DataFrame:
    """Documents of the shards: doc_id, start (ids of all documents before), n_tokens, then
    ``ids array<long>`` or, with ``digest``, ``ids_crc32`` of the ids as unsigned 32-bit integers."""
    schema = "doc_id long, start long, n_tokens long, " + ("ids_crc32 long" if digest else "ids array<long>")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def out(rows):
            types = (pa.int64(), pa.int64(), pa.int64(), pa.int64() if digest else pa.list_(pa.int64()))
            return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows, strict=True), types, strict=True)], names=["doc_id", "start", "n_tokens", "ids_crc32" if digest else "ids"])

        for batch in batches:
            for path, start in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                fs, name = open_fs(path)
                with fs.open_input_file(name) as source:
                    rows, held = [], 0
                    for doc_id, ids in ShardReader(source, source.size()).documents():
                        rows.append((doc_id, start, len(ids), zlib.crc32(ids.astype("<u4").tobytes()) if digest else ids.tolist()))
                        start += len(ids)
                        held += 1 if digest else 1 + len(ids) // 64
                        if held >= 4096:
                            yield out(rows)
                            rows, held = [], 0
                    if rows:
                        yield out(rows)

    n = max(1, min(manifest.count(), 4 * int(spark.conf.get("spark.sql.shuffle.partitions"))))
    return manifest.select("path", "first_token").repartition(n).mapInArrow(run, schema)


def token_digests(docs: DataFrame, tokenizer_path: str, end_id: int = 2) -> DataFrame:
    spark = docs.sparkSession
    manifest = write_shards(docs, tokenizer_path, scratch(spark, "tokens"), end_id)
    return read_shards(spark, manifest, digest=True)
