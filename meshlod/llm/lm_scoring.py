"""Cross-entropy difference: how much better a target model explains a document than a background one.

Both models are word bigrams over ONE vocabulary: all words of the corpus, without a cap (``words`` = None),
or its ``words`` commonest ones and classes of the rest by length and first byte. Counts of words and of
bigrams cover every word of every document. A bigram's probability interpolates its count with the word's
own probability (absolute discounting with the freed mass, Kneser-Ney's discount estimate), and the word's
with the uniform one, in both models alike. Words are told apart by 64-bit hashes. With ``leave_out`` a
document is scored by the counts of all others: its own words, bigrams and kinds of followers go from the
background, and from the target if it is one; discounts and vocabulary stay.

No task and not the driver holds the vocabulary. The texts are read once, in chunks of ``CHUNK_TOKENS``:

* A chunk's tokens go to a file of the shared folder, as places in the chunk's sorted words. Each of its
  distinct bigrams is asked about once, of the owner of a range of bigram hashes, with the chunk's counts.
  So a word that is everywhere costs an owner one entry for each chunk.
* An owner sums the counts and answers each chunk in the order it asked. The first that asked learns it:
  so each distinct bigram is counted once as a kind of its context.
* With the answers a chunk asks about its words (tokens and kinds of followers), of ranges of word hashes.
* With those answers a chunk has all that its documents' losses need, and no document leaves it.

What moves is a few bytes for each distinct bigram of a chunk, whatever the number of chunks. Chunk files
have names of their own for each attempt, and rows name the files, so lost executors do no harm.

Null texts and texts without words have no tokens and get null scores. Rows with null ids and repeated
rows are scored and counted each. With no target documents all scores are null; an empty table gives
an empty one. A very long text is one chunk of its own. Ties don't arise but in the capped vocabulary, where
the lesser word wins.
"""

from __future__ import annotations

import struct
import uuid
from collections import Counter
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import materialize, scratch
from .common import broadcast_if_small, id_text, open_fs

WORDS = 1900
CLASSES = 147
SIZE = WORDS + CLASSES + 1  # and the border of a document
CHUNK_TOKENS = 2_000_000
PART_CHARS = 1 << 25

KEEP = bytes(c if c >= 128 or chr(c) in "0123456789abcdefghijklmnopqrstuvwxyz" else c + 32 if 65 <= c <= 90 else 32 for c in range(256))
MIX1, MIX2, MIX3 = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB))


def words_of(text: str | None) -> list[bytes]:
    return (text or "").encode().translate(KEEP).split()


class Vocabulary(dict):
    """Word numbers from 1; a rare word gets the number of its class."""

    def __missing__(self, word: bytes) -> int:
        return WORDS + 1 + 7 * ((word[0] * 31 >> 3) % 21) + min(6, len(word) >> 1)


class _WordHash(dict):
    def __missing__(self, word: bytes) -> int:
        import xxhash

        if len(self) > 200_000:
            self.clear()
        self[word] = h = xxhash.xxh3_64_intdigest(word) or 1  # 0 is the border
        return h


_HASH = _WordHash()


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit words."""
    x = (x ^ x >> np.uint64(30)) * MIX2
    x = (x ^ x >> np.uint64(27)) * MIX3
    return x ^ x >> np.uint64(31)


def word_counts(docs: DataFrame, **columns: str) -> DataFrame:
    """word binary, n: counted within each batch, then summed by Spark."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: Counter = Counter()

        def out() -> pa.RecordBatch:
            got = pa.RecordBatch.from_arrays([pa.array(list(counts), pa.binary()), pa.array(list(counts.values()), pa.int64())], names=["word", "n"])
            counts.clear()
            return got

        for batch in batches:
            for text in batch.column(0).to_pylist():
                counts.update(words_of(text))
            if len(counts) > 200_000:
                yield out()
        yield out()

    return id_text(docs, **columns).select("text").mapInArrow(run, "word binary, n long").groupBy("word").agg(F.sum("n").alias("n"))


def vocabulary(docs: DataFrame, words: int = WORDS, **columns: str) -> Vocabulary:
    """The commonest words (ties by the word): a top-k of fixed size."""
    top = word_counts(docs, **columns).orderBy(F.desc("n"), "word").limit(words).collect()
    return Vocabulary({bytes(r.word): k + 1 for k, r in enumerate(top)})


def _pack(*columns: np.ndarray) -> bytes:
    """Columns of equal length as byte planes, compressed."""
    planes = b"".join(c.view("u1").reshape(len(c), c.itemsize).T.tobytes() for c in columns)
    return struct.pack("<I", len(columns[0])) + zstandard.ZstdCompressor(level=1).compress(planes)


def _unpack(block: bytes, *kinds: str) -> list[np.ndarray]:
    n = struct.unpack_from("<I", block)[0]
    widths = [np.dtype(k).itemsize for k in kinds]
    raw = np.frombuffer(zstandard.ZstdDecompressor().decompress(block[4:], max_output_size=n * sum(widths)), "u1")
    edge = np.concatenate([[0], np.cumsum(widths)]) * n
    return [np.ascontiguousarray(raw[a:b].reshape(w, n).T).view(k).ravel() for a, b, w, k in zip(edge[:-1].tolist(), edge[1:].tolist(), widths, kinds, strict=True)]


def _ranges(x: np.ndarray, parts: int) -> np.ndarray:
    """Which of so many equal ranges of the hashes each one is in."""
    return ((x >> np.uint64(32)) * np.uint64(parts) >> np.uint64(32)).astype("i8")


def _join(*blobs: bytes) -> bytes:
    return struct.pack(f"<{len(blobs)}Q", *map(len, blobs)) + b"".join(blobs)


def _split(blob: bytes, n: int) -> list[bytes]:
    edge = np.cumsum([8 * n, *struct.unpack_from(f"<{n}Q", blob)]).tolist()
    return [blob[x:y] for x, y in zip(edge[:-1], edge[1:], strict=True)]


def _steps(x: np.ndarray) -> np.ndarray:
    """Ascending numbers as differences."""
    return np.diff(x, prepend=np.zeros(1, x.dtype))


def _save(folder: str, blob: bytes) -> str:
    """Write a file of a new name below the folder; its URI."""
    fs, path = open_fs(folder)
    fs.create_dir(path, recursive=True)
    name = uuid.uuid4().hex
    with fs.open_output_stream(f"{path}/{name}", compression=None) as sink:
        sink.write(blob)
    return f"{folder}/{name}"


def _load(uri: str) -> bytes:
    fs, path = open_fs(uri)
    with fs.open_input_stream(path, compression=None) as source:
        return source.read()


class Chunk:
    """Documents (``ids``, ``valid``, words ``n``, target ``marks``) and their tokens: for each token and each
    document's end its bigram (``pair``), distinct ones being (``a``, ``b``), places in the sorted hashes
    ``words``; ``doc``, the document of each token."""

    def __init__(self, ids: np.ndarray, valid: np.ndarray, n: np.ndarray, marks: np.ndarray, words: np.ndarray, codes: np.ndarray) -> None:
        self.ids, self.valid, self.n, self.marks, self.words, self.codes = ids, valid, n, marks, words, codes
        rows = np.flatnonzero(n)
        ends = np.cumsum(n[rows] + 1)
        first = np.zeros(len(codes) + len(rows), bool)
        first[ends - n[rows] - 1] = True
        a = np.zeros(len(first), "u8")  # the border comes first among the words
        a[~first] = codes
        b = np.roll(a, -1)
        b[ends - 1] = 0
        self.doc = np.repeat(rows, n[rows] + 1).astype("u4")
        pairs, self.pair = np.unique(a << np.uint64(32) | b, return_inverse=True)
        self.a, self.b = (pairs >> np.uint64(32)).astype("u4"), pairs.astype("u4")

    @classmethod
    def of(cls, ids: list, n: np.ndarray, marks: np.ndarray, hashes: np.ndarray) -> "Chunk":
        words, codes = np.unique(np.concatenate([np.zeros(1, "u8"), hashes]), return_inverse=True)
        return cls(np.array([x or 0 for x in ids], "i8"), np.array([x is not None for x in ids], "u1"), n, marks.astype("u1"), words, codes[1:].astype("u4"))

    def dump(self) -> bytes:
        return _join(_pack(self.ids, self.valid, self.n, self.marks), _pack(_steps(self.words)), _pack(self.codes))

    @classmethod
    def load(cls, uri: str) -> "Chunk":
        facts, words, codes = _split(_load(uri), 3)
        return cls(*_unpack(facts, "i8", "u1", "i8", "u1"), np.cumsum(_unpack(words, "u8")[0], dtype="u8"), _unpack(codes, "u4")[0])

    def keys(self) -> np.ndarray:
        """Hashes of the distinct bigrams."""
        return mix(self.words[self.a] * MIX1 + mix(self.words ^ MIX2)[self.b])

    def counts(self) -> list[np.ndarray]:
        """Tokens of each distinct bigram, in target documents and in all."""
        size = len(self.a)
        return [np.bincount(self.pair, self.marks[self.doc], size).astype("u8"), np.bincount(self.pair, minlength=size).astype("u8")]


def _cut(sorted_hashes: np.ndarray, parts: int) -> list[tuple[int, int, int]]:
    """(owner, from, to) of the owners that have any; of none at all, the first."""
    edge = np.searchsorted(_ranges(sorted_hashes, parts), np.arange(parts + 1)).tolist()
    return [(k, edge[k], edge[k + 1]) for k in range(parts) if edge[k] < edge[k + 1]] or [(0, 0, 0)]


def _batch(schema: str, rows: list[tuple]) -> pa.RecordBatch:
    kinds = {"long": pa.int64(), "int": pa.int32(), "string": pa.string(), "binary": pa.binary(), "double": pa.float64(), "array<long>": pa.list_(pa.int64())}
    fields = [f.split() for f in schema.split(", ")]
    columns = list(zip(*rows, strict=True)) if rows else [[] for _ in fields]
    return pa.RecordBatch.from_arrays([pa.array(c, kinds[kind]) for c, (_, kind) in zip(columns, fields, strict=True)], names=[name for name, _ in fields])


def _grouped(batches: Iterator[pa.RecordBatch], key: int) -> Iterator[list[tuple]]:
    """Runs of rows with the same value in a column."""
    held: list[tuple] = []
    for batch in batches:
        for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if held and row[key] != held[-1][key]:
                yield held
                held = []
            held.append(row)
    if held:
        yield held


ASKED = "part int, chunk long, tokens string, block binary"
ANSWERED = "chunk long, part int, tokens string, block binary, stats array<long>"
WORDS_ASKED = "owner int, chunk long, tokens string, pairs string, block binary, stats array<long>"
WORDS_ANSWERED = "chunk long, owner int, tokens string, pairs string, block binary, stats array<long>"
SCORED = "doc_id long, n_tokens long, target_loss double, background_loss double, difference double"


def asked(marked: DataFrame, parts: int, vocab: Vocabulary | None, folder: str) -> DataFrame:
    """Chunks go to files; rows are their questions about bigrams."""
    name = _HASH.__getitem__ if vocab is None else vocab.__getitem__

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number = TaskContext.get().partitionId() << 32
        held: list[tuple[list, np.ndarray, np.ndarray, np.ndarray]] = []
        tokens = docs = 0

        def flush() -> pa.RecordBatch:
            chunk = Chunk.of([x for h in held for x in h[0]], *(np.concatenate([h[k] for h in held]) for k in (1, 2, 3)))
            held.clear()
            uri = _save(folder, chunk.dump())
            keys = chunk.keys()
            order = np.argsort(keys)
            keys, (target, every) = keys[order], (c[order] for c in chunk.counts())
            return _batch(ASKED, [(k, number, uri, _pack(_steps(keys[i:j]), target[i:j], every[i:j])) for k, i, j in _cut(keys, parts)])

        for batch in batches:
            for piece in (batch.slice(k, 256) for k in range(0, batch.num_rows, 256)):
                words = [words_of(text) for text in piece.column(1).to_pylist()]
                n = np.array([len(w) for w in words], "i8")
                held.append((piece.column(0).to_pylist(), n, np.array(piece.column(2).to_pylist(), "i8"), np.fromiter(map(name, chain.from_iterable(words)), "u8", int(n.sum()))))
                tokens += int(n.sum())
                docs += len(n)
                if tokens >= CHUNK_TOKENS or docs >= CHUNK_TOKENS // 4:
                    yield flush()
                    number, tokens, docs = number + 1, 0, 0
        if held:
            yield flush()

    return marked.select("doc_id", "text", "target").mapInArrow(run, ASKED)


def _summed(blocks: list[bytes], values: int) -> tuple[np.ndarray, np.ndarray, list[list[np.ndarray]], list[np.ndarray], list[int]]:
    """Questions of one owner: distinct hashes, each entry's place in them, the entries' values, the sums of
    each value, and where each block's entries begin."""
    got = [_unpack(b, *["u8"] * (values + 1)) for b in blocks]
    every, at = np.unique(np.concatenate([np.cumsum(g[0], dtype="u8") for g in got]), return_inverse=True)
    flat = [np.concatenate([g[k] for g in got]) for k in range(1, values + 1)]
    sums = [np.zeros(len(every), "u8") for _ in flat]
    for total, value in zip(sums, flat, strict=True):
        np.add.at(total, at, value)
    return every, at, flat, sums, np.cumsum([0] + [len(g[0]) for g in got]).tolist()


def answered(questions: DataFrame, parts: int) -> DataFrame:
    """For each chunk, in the order it asked: tokens of each bigram in target and in all documents, and
    whether the chunk is the first that has it there. ``stats`` (one row an owner): bigrams met once and
    twice by the target and by all."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in _grouped(batches, 0):
            _, at, flat, sums, edge = _summed([r[3] for r in rows], 2)
            first = np.zeros(len(at), "u1")
            for bit, value in ((1, flat[0]), (2, flat[1])):
                some = np.flatnonzero(value)
                first[some[np.unique(at[some], return_index=True)[1]]] |= bit
            once = [int((s == k).sum()) for s in sums for k in (1, 2)]
            for k, (part, chunk, uri, _) in enumerate(rows):
                own = slice(edge[k], edge[k + 1])
                yield _batch(ANSWERED, [(chunk, part, uri, _pack(*(s[at[own]] for s in sums), first[own]), once if k == 0 else [0] * 4)])

    return questions.repartition(parts, "part").sortWithinPartitions("part", "chunk").mapInArrow(run, ANSWERED)


def words_asked(answers: DataFrame, parts: int, folder: str) -> DataFrame:
    """Each chunk's questions about its words: as contexts, tokens in target and all, kinds of followers in
    target and all (each kind told by one chunk). Bigram counts go to a file beside the chunk's."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in _grouped(batches, 0):
            chunk = Chunk.load(rows[0][2])
            got = [np.concatenate(v) for v in zip(*(_unpack(r[3], "u8", "u8", "u1") for r in rows), strict=True)]
            place = np.empty(len(chunk.a), "i8")
            place[np.argsort(chunk.keys())] = np.arange(len(place))
            target, every, first = (v[place] for v in got)
            uri = _save(folder, _pack(target, every))
            size = len(chunk.words)
            values = [np.bincount(chunk.a, v, size).astype("u8") for v in (*chunk.counts(), first & 1, first >> 1)]
            stats = [sum(x) for x in zip(*(r[4] for r in rows), strict=True)]
            yield _batch(WORDS_ASKED, [(k, rows[0][0], rows[0][2], uri, _pack(_steps(chunk.words[i:j]), *(v[i:j] for v in values)), stats if i == 0 else [0] * 4) for k, i, j in _cut(chunk.words, parts)])

    return answers.repartition(parts, "chunk").sortWithinPartitions("chunk", "part").mapInArrow(run, WORDS_ASKED)


def words_answered(questions: DataFrame, parts: int) -> DataFrame:
    """For each chunk the sums of its words. ``stats`` adds tokens of target and all, and distinct words."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in _grouped(batches, 0):
            every, at, _, sums, edge = _summed([r[4] for r in rows], 4)
            totals = [int(sums[0].sum()), int(sums[1].sum()), int((sums[1] > 0).sum())]
            for k, (owner, chunk, tokens, pairs, _, stats) in enumerate(rows):
                own = slice(edge[k], edge[k + 1])
                yield _batch(WORDS_ANSWERED, [(chunk, owner, tokens, pairs, _pack(*(s[at[own]] for s in sums)), [*stats, *(totals if k == 0 else [0] * 3)])])

    return questions.repartition(parts, "owner").sortWithinPartitions("owner", "chunk").mapInArrow(run, WORDS_ANSWERED)


def losses(counts: np.ndarray, before: np.ndarray, kinds: np.ndarray, after: np.ndarray, d: float, total: int, size: int) -> np.ndarray:
    """Nats of bigrams under the interpolated model of these counts."""
    unigram = (after + 1) / (total + size)
    weight = np.where(before > 0, d * kinds / np.maximum(before, 1), 1.0)
    return -np.log(np.maximum(counts - d, 0) / np.maximum(before, 1) + weight * unigram)


def chunk_scores(chunk: Chunk, pairs: list[np.ndarray], words: list[np.ndarray], discounts: list[float], totals: list[int], size: int, leave_out: bool) -> list[np.ndarray]:
    """Sums of losses of each document, under the target and the background model."""
    # A document's distinct bigrams, by context; how often it has each.
    entry, m = np.unique(chunk.doc.astype("u8") * np.uint64(len(chunk.a)) + chunk.pair.astype("u8"), return_counts=True)
    doc, pair = (entry // np.uint64(len(chunk.a))).astype("i8"), (entry % np.uint64(len(chunk.a))).astype("i8")
    a, b = chunk.a[pair].astype("i8"), chunk.b[pair].astype("i8")
    context = doc * len(chunk.words) + a
    new = np.concatenate([[True], context[1:] != context[:-1]])
    begin, group = np.flatnonzero(new), np.cumsum(new) - 1
    own = np.add.reduceat(m, begin)  # of the context's word in the document
    follower = np.searchsorted(context[begin], doc * len(chunk.words) + b)
    out = []
    for k in (0, 1):
        count = pairs[k].astype("i8")[pair]
        mine = np.zeros(len(doc), "i8") if not leave_out else np.ones(len(doc), "i8") if k else chunk.marks[doc].astype("i8")
        alone = np.add.reduceat((count == m).astype("i8"), begin)
        of = lambda v: words[v].astype("i8")
        before = of(k)[a] - mine * own[group]
        kinds = of(k + 2)[a] - mine * alone[group]
        after = of(k)[b] - mine * own[follower]
        total = totals[k] - mine * (chunk.n[doc] + 1)
        loss = losses(count - mine * m, before, kinds, after, discounts[k], total, size)
        out.append(np.bincount(doc, loss * m, len(chunk.n)))
    return out


def scored(answers: DataFrame, parts: int, discounts: list[float], totals: list[int], size: int, leave_out: bool) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in _grouped(batches, 0):
            chunk = Chunk.load(rows[0][2])
            words = [np.concatenate(v) for v in zip(*(_unpack(r[4], "u8", "u8", "u8", "u8") for r in rows), strict=True)]
            ids = pa.array(chunk.ids, mask=chunk.valid == 0)
            none = pa.array([None] * len(ids), pa.float64())
            columns = [none, none, none]
            if totals[0] and len(chunk.a):  # else no model or no token
                sums = chunk_scores(chunk, _unpack(_load(rows[0][3]), "u8", "u8"), words, discounts, totals, size, leave_out)
                means = [np.round(x / (chunk.n + 1), 9) for x in sums]
                columns = [pa.array(x, mask=chunk.n == 0) for x in (*means, np.round(means[0] - means[1], 9))]
            whole = pa.RecordBatch.from_arrays([ids, pa.array(chunk.n), *columns], names=[f.split()[0] for f in SCORED.split(", ")])
            for k in range(0, whole.num_rows, 50_000):
                yield whole.slice(k, 50_000)

    return answers.repartition(parts, "chunk").sortWithinPartitions("chunk", "owner").mapInArrow(run, SCORED)


def score(marked: DataFrame, words: int | None = None, leave_out: bool = False) -> DataFrame:
    """doc_id, n_tokens, target_loss, background_loss, difference (target minus background, nats a
    token: the lower, the closer to the target)."""
    spark = marked.sparkSession
    vocab = None if words is None else vocabulary(marked, words)
    chars = marked.agg(F.sum(F.length("text"))).first()[0] or 0
    parts = max(4, chars // PART_CHARS)
    folder = scratch(spark, "chunks")
    pairs = answered(asked(marked, parts, vocab, folder), parts)
    answers = materialize(words_answered(words_asked(pairs, parts, folder), parts), "answers")
    found = answers.agg(*(F.coalesce(F.sum(F.col("stats")[k]), F.lit(0)).alias(f"s{k}") for k in range(7))).first()
    discounts = [float(one / (one + 2.0 * two)) if one else 0.5 for one, two in ((found.s0, found.s1), (found.s2, found.s3))]
    size = found.s6 if words is None else SIZE  # the border is one of the words
    return scored(answers, parts, discounts, [found.s4, found.s5], size, leave_out)


def cross_entropy_difference(docs: DataFrame, targets: DataFrame, id_col: str = "doc_id", words: int | None = WORDS, leave_out: bool = False) -> DataFrame:
    """Score ``docs`` against the target documents, those whose id is in ``targets``. ``words``: the
    commonest words only, or None for all; ``leave_out``: without the scored document's own counts."""
    chosen = targets.select(F.col(id_col).cast("long").alias("target_id")).where("target_id IS NOT NULL").distinct()
    rows = id_text(docs)
    chosen = broadcast_if_small(chosen.withColumn("target", F.lit(True)))
    return score(rows.join(chosen, rows.doc_id == F.col("target_id"), "left").select("doc_id", "text", F.coalesce("target", F.lit(False)).alias("target")), words, leave_out)
