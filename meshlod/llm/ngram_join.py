"""N-gram Jaccard join: linked classes of documents whose word-shingle sets are alike.

A document's set holds the 64-bit hashes of its distinct ``n``-word shingles. Two sets link when their
Jaccard similarity is at least ``percent`` / 100. The join never compares all with all:

* Size bands. Linked sets differ in size by the threshold at most, so they lie in one band or in
  neighbouring ones; each band serves as a configuration for its own sets and for those of the next
  that can link downwards.
* Rare prefixes. Shingles are ordered by how often they occur, rarest first. Two linked sets of a
  configuration share at least one of the first few (a tenth of the set, for a threshold of 0.9), so
  these are a set's keys. Frequencies come from one pass over all texts: a table of hashed counters of
  fixed size, which is summed over the tasks and sent to all. Counters that several shingles share only
  move a shingle back in the order; any order gives exact results, a good one gives few false partners.
* Stars. A task sorts the keys of some thousand documents, keeps one document of each key as its leader
  and sends key ranges as compressed blocks; the task of a range joins the leaders of one key. So a key
  that a third of all documents have costs its range one entry for each of those blocks. Equal sets are
  one node, that of the least id.
* Pairs. All nodes of a key are compared: those of a small key as pairs, those of a large one dealt over
  tiles of bounded size, each pair of tiles to one task. A pair with several keys is compared once: under
  the least of its large keys, else as a pair. A hashed bitmap of each set (parities of its elements in
  512 cells or more) bounds the overlap from above by a bit count; only tiles with a pair that passes get
  the texts, and what passes is verified on the sets. A tile returns numbers of links, and links enough
  to join its components, which alternating star contraction joins for all.

Result: one row for each document with the size of its set, its class (the smallest id reachable by
links) and the number of other documents it links with, copies among them.
Null or wordless texts have an empty set and link with nothing. Rows with null ids get a null class.
Repeated ids are one document with several texts: what any of its texts links to belongs to it.
"""

from __future__ import annotations

import struct
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import materialize
from .common import broadcast_if_small, id_text

LOWER = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))
MIX1, MIX2, MIX3 = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB))
CELLS = 512
GROWTH = 3, 2  # sizes of a band grow by this ratio
CHUNK_DOCS, CHUNK_KEYS = 4096, 2_000_000
SMALL_KEY = 16  # documents of a key that are compared as pairs
HOT = 1000  # rows of a key beyond which the key's facts go to the rows
COUNTERS, SLICES, SALTS = 1 << 22, 64, 32  # hashed counters of the order; how their sums are dealt

_WORDS: dict[bytes, int] = {}


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit words."""
    x = (x ^ x >> np.uint64(30)) * MIX2
    x = (x ^ x >> np.uint64(27)) * MIX3
    return x ^ x >> np.uint64(31)


class _WordHash(dict):
    def __missing__(self, word: bytes) -> int:
        import xxhash

        if len(self) > 200_000:
            self.clear()
        self[word] = h = xxhash.xxh3_64_intdigest(word)
        return h


_HASH = _WordHash()


def shingles(text: str | None, n: int = 3) -> np.ndarray:
    """Sorted distinct hashes of the n-word shingles; of the whole sequence if it is shorter."""
    words = (text or "").encode().translate(LOWER).split()
    if not words:
        return np.zeros(0, "u8")
    h = np.fromiter(map(_HASH.__getitem__, words), "u8", len(words))
    size = min(n, len(words))
    out = np.full(len(words) - size + 1, size, "u8")
    for k in range(size):
        out = mix(out * MIX1 + h[k : len(h) - size + 1 + k])
    return np.unique(out)


def shingle_sets(texts: list[str | None], n: int) -> list[np.ndarray]:
    """``shingles`` of many texts, hashed in one go."""
    words = [(text or "").encode().translate(LOWER).split() for text in texts]
    edge = np.concatenate([[0], np.cumsum([len(w) for w in words])]).astype("i8").tolist()
    h = np.fromiter(map(_HASH.__getitem__, chain.from_iterable(words)), "u8", edge[-1])
    rolled = np.full(max(0, len(h) - n + 1), n, "u8")
    for k in range(n):
        rolled = mix(rolled * MIX1 + h[k : k + len(rolled)])
    return [np.unique(rolled[a : b - n + 1]) if b - a >= n else shingles(text, n) for text, a, b in zip(texts, edge[:-1], edge[1:], strict=True)]


def rarity(docs: DataFrame, n: int, counters: int = COUNTERS, **columns: str) -> np.ndarray:
    """For each hashed counter the logarithm of the number of (document, shingle) pairs it has seen, in
    quarters of a power of two: a table of fixed size, whatever the number of documents."""
    zstd = zstandard.ZstdCompressor

    def rows(found: dict[int, np.ndarray], salt: int) -> pa.RecordBatch:
        blobs = [zstd(level=1).compress(np.minimum(x, 2**32 - 1).astype("u4").view("u1").reshape(-1, 4).T.tobytes()) for x in found.values()]
        return pa.RecordBatch.from_arrays([pa.array(found, pa.int32()), pa.array([salt] * len(found), pa.int32()), pa.array(blobs, pa.binary())], names=["slice", "salt", "counts"])

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(counters, "u4")
        for batch in batches:
            for k in range(0, batch.num_rows, 512):
                sets = shingle_sets(batch.column(1).slice(k, 512).to_pylist(), n)
                np.add.at(counts, (np.concatenate(sets) & np.uint64(counters - 1)).astype("i8"), np.uint32(1))
        yield rows({k: x for k, x in enumerate(np.split(counts, SLICES)) if x.any()}, TaskContext.get().partitionId() % SALTS)

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for k, blob in zip(batch.column(0).to_pylist(), batch.column(2).to_pylist(), strict=True):
                raw = zstandard.ZstdDecompressor().decompress(blob, max_output_size=4 * counters // SLICES)
                x = np.ascontiguousarray(np.frombuffer(raw, "u1").reshape(4, -1).T).view("u4").ravel()
                sums[k] = sums.get(k, 0) + x.astype("u8")
        yield rows(sums, 0)

    schema = "slice int, salt int, counts binary"
    sums = id_text(docs, **columns).mapInArrow(count, schema).repartition(SLICES, "slice", "salt").mapInArrow(add, schema).repartition(SLICES, "slice").mapInArrow(add, schema)
    out = np.zeros((SLICES, counters // SLICES), "u1")
    for k, _, blob in sums.collect():  # one row a slice
        raw = zstandard.ZstdDecompressor().decompress(blob, max_output_size=4 * counters // SLICES)
        x = np.ascontiguousarray(np.frombuffer(raw, "u1").reshape(4, -1).T).view("u4").ravel()
        out[k] = 4 * np.log2(1.0 + x)
    return out.ravel()


def band_of(size: int, percent: int) -> tuple[int, int, int]:
    """(band, its last size, the last size of the band before): a set's partners lie in its own band or
    a neighbour."""
    first, before, k = 1, 0, 0
    while True:
        after = max(first + 1, first * 100 // percent + 1, first * GROWTH[0] // GROWTH[1])
        if size < after:
            return k, after - 1, before
        before, first, k = after - 1, after, k + 1


def differences(last: int, percent: int) -> int:
    """The most elements by which linked sets differ, the smaller having at most ``last`` elements."""
    return (last + last * 100 // percent) * (100 - percent) // (100 + percent)


_BANDS: dict[tuple[int, int], tuple[int, int, int]] = {}


def keys_of(s: np.ndarray, percent: int, ranks: np.ndarray) -> np.ndarray:
    """Keys of a set under its two configurations: its rarest shingles, as many as it takes to share
    one with any partner."""
    size = len(s)
    if not size:
        return s
    if (size, percent) not in _BANDS:
        if len(_BANDS) > 100_000:
            _BANDS.clear()
        _BANDS[size, percent] = band_of(size, percent)
    band, last, before = _BANDS[size, percent]
    # Too large for any partner in the lower band, or only equal sets can link, and they are one node.
    configs = [k for k, top in ((band, last), (band - 1, before)) if top and size * percent <= top * 100 and differences(top, percent)]
    if not configs:
        return s[:0]
    order = ranks[(s & np.uint64(len(ranks) - 1)).astype("i8")].astype("u8") << np.uint64(56) | mix(s ^ MIX1) >> np.uint64(8)
    n = size - -(-size * percent // 100) + 1
    prefix = mix(np.partition(order, n - 1)[:n] + MIX2)
    return np.concatenate([prefix ^ mix(np.full(1, k + 1, "u8") * MIX3) for k in configs])


def bitmap(s: np.ndarray) -> np.ndarray:
    """Parity of the elements in each of 512 cells, or in twice to four times as many as the set has
    elements, as 64-bit words."""
    cells = CELLS
    while cells < 2 * len(s):
        cells *= 2
    odd = np.bincount((s & np.uint64(cells - 1)).astype("i8"), minlength=cells).astype("u1") & 1
    return np.packbits(odd, bitorder="little").view("u8")


def fold(bits: np.ndarray, words: int) -> np.ndarray:
    """The same parities in fewer cells: a set's coarser bitmap is its finer one's halves combined."""
    while bits.shape[-1] > words:
        half = bits.shape[-1] // 2
        bits = bits[..., :half] ^ bits[..., half:]
    return bits


def apart(a: np.ndarray, b: np.ndarray) -> int:
    """Cells in which two sets differ: at most the number of elements in which they do."""
    words = min(len(a), len(b))
    return int(np.bitwise_count(fold(a, words) ^ fold(b, words)).sum())


def enough(overlap, sizes, percent: int):
    """Whether 100 * overlap >= percent * union, in whole numbers."""
    return (100 + percent) * overlap >= percent * sizes


def verify(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    """Exact test on sorted arrays."""
    return bool(enough(len(np.intersect1d(a, b, assume_unique=True)), len(a) + len(b), percent))


def pack_block(keys: np.ndarray, *ids: np.ndarray) -> bytes:
    """Sorted keys and aligned document ids, compressed: differences of the keys in byte planes, ids as
    places in a table of the distinct ones."""
    table, places = np.unique(np.concatenate(ids), return_inverse=True)
    steps = np.diff(keys, prepend=np.zeros(1, "u8"))
    planes = steps.view("u1").reshape(-1, 8).T.tobytes() + places.astype("u4").view("u1").reshape(-1, 4).T.tobytes() + np.diff(table, prepend=0).astype("i8").view("u1").reshape(-1, 8).T.tobytes()
    return struct.pack("<II", len(keys), len(table)) + zstandard.ZstdCompressor(level=1).compress(planes)


def unpack_block(block: bytes, ids: int) -> tuple[np.ndarray, ...]:
    n, m = struct.unpack_from("<II", block)
    raw = np.frombuffer(zstandard.ZstdDecompressor().decompress(block[8:], max_output_size=8 * n + 4 * n * ids + 8 * m), "u1")
    planes = lambda a, rows, width: np.ascontiguousarray(raw[a : a + rows * width].reshape(width, rows).T)
    keys = np.cumsum(planes(0, n, 8).view("u8").ravel(), dtype="u8")
    places = planes(8 * n, n * ids, 4).view("u4").ravel()
    table = np.cumsum(planes(8 * n + 4 * n * ids, m, 8).view("i8").ravel())
    return keys, *table[places].reshape(ids, n)


def _stars(keys: np.ndarray, docs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sort by key and document; which rows lead their key, and each row's leader."""
    order = np.lexsort((docs, keys))
    keys, docs = keys[order], docs[order]
    first = np.ones(len(keys), bool)
    first[1:] = keys[1:] != keys[:-1]
    leader = docs[np.flatnonzero(first)[np.cumsum(first) - 1]] if len(keys) else docs
    keep = first | (docs != leader)
    return keys[keep], docs[keep], np.where(first[keep], -1, leader[keep])


FACTS = "doc_id long, n_shingles int, set_lo long, set_hi long, bits array<long>, part int, heads binary, tails binary"


def signatures(docs: DataFrame, n: int, percent: int, parts: int, **columns: str) -> DataFrame:
    """One narrow pass over the texts with two kinds of rows. Facts (part null): a document's set size,
    a 128-bit digest of the set, its bitmap. Blocks (part = a range of keys): ``heads``, the leaders of
    the block's keys, and ``tails``, the documents behind them (key, document, leader)."""
    table = docs.sparkSession.sparkContext.broadcast(rarity(docs, n, **columns).tobytes())  # of fixed size

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ("doc_id", "n_shingles", "set_lo", "set_hi", "bits", "part", "heads", "tails")
        types = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.int32(), pa.binary(), pa.binary())

        def out(rows: int, **got) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(got.get(k, [None] * rows), t) for k, t in zip(names, types, strict=True)], names=list(names))

        keys: list[np.ndarray] = []
        owners: list[int] = []
        seen: set[tuple[int, int]] = set()
        held = 0
        ranks = np.frombuffer(table.value, "u1")

        def flush() -> pa.RecordBatch:
            every, docs_, leader = _stars(np.concatenate(keys), np.repeat(np.array(owners, "i8"), [len(k) for k in keys]))
            cuts = np.searchsorted(every, (np.arange(1, parts) * (2.0**64 / parts)).astype("u8")) if parts > 1 else np.zeros(0, "i8")
            edge = [0, *cuts.tolist(), len(every)]
            rows: list[tuple] = []
            for k in range(parts):
                a, b = edge[k], edge[k + 1]
                if a < b:
                    lead = leader[a:b] < 0
                    tail = ~lead
                    rows.append((k, pack_block(every[a:b][lead], docs_[a:b][lead]), pack_block(every[a:b][tail], docs_[a:b][tail], leader[a:b][tail]) if tail.any() else None))
            keys.clear()
            owners.clear()
            seen.clear()
            return out(len(rows), part=[r[0] for r in rows], heads=[r[1] for r in rows], tails=[r[2] for r in rows])

        for batch in batches:
            for part in (batch.slice(k, 512) for k in range(0, batch.num_rows, 512)):
                got: dict[str, list] = {k: [] for k in ("doc_id", "n_shingles", "set_lo", "set_hi", "bits")}
                for doc_id, s in zip(part.column(0).to_pylist(), shingle_sets(part.column(1).to_pylist(), n), strict=True):
                    lo, hi = np.array([mix(s).sum(dtype="u8"), mix(s ^ MIX3).sum(dtype="u8")]).view("i8").tolist()
                    for name, value in zip(got, (doc_id, len(s), lo, hi, bitmap(s).view("i8")), strict=True):
                        got[name].append(value)
                    if len(s) and doc_id is not None and (lo, hi) not in seen:
                        # Equal sets of one block send their keys once; copies are linked by their digest.
                        seen.add((lo, hi))
                        keys.append(keys_of(s, percent, ranks))
                        owners.append(doc_id)
                        held += len(keys[-1])
                        if len(owners) >= CHUNK_DOCS or held >= CHUNK_KEYS:
                            yield flush()
                            held = 0
                yield out(part.num_rows, **got)
        if owners:
            yield flush()

    return id_text(docs, **columns).mapInArrow(run, FACTS)


def members(blocks: DataFrame, parts: int) -> DataFrame:
    """key, leader, doc: the stars of all keys that two documents have. A task holds the leaders of its
    range; the documents behind them stream through."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def out(key, leader, doc) -> Iterator[pa.RecordBatch]:
            for k in range(0, len(key), 200_000):
                yield pa.RecordBatch.from_arrays([pa.array(x[k : k + 200_000].view("i8")) for x in (key, leader, doc)], names=["key", "leader", "doc"])

        keys: list[np.ndarray] = []
        docs: list[np.ndarray] = []
        current = None

        def stars() -> Iterator[pa.RecordBatch]:
            every, who, leader = _stars(np.concatenate(keys), np.concatenate(docs))
            tail = leader >= 0
            keys.clear()
            docs.clear()
            yield from out(every[tail], leader[tail], who[tail])

        for batch in batches:
            for part, heads, tails in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if part != current and keys:
                    yield from stars()
                current = part
                key, doc = unpack_block(heads, 1)
                keys.append(key)
                docs.append(doc)
                if tails is not None:
                    key, doc, leader = unpack_block(tails, 2)
                    yield from out(key, leader, doc)
        if keys:
            yield from stars()

    return blocks.select("part", "heads", "tails").repartition(parts, "part").sortWithinPartitions("part").mapInArrow(run, "key long, leader long, doc long")


def join_hot(rows: DataFrame, facts: DataFrame, on: list[str]) -> DataFrame:
    """Inner join of ``rows`` with ``facts``, one row a key, whose ``n`` is the number of the key's rows. The
    rows of hot keys, of which there are few, stay where they are; only the others move to their key."""
    hot = broadcast_if_small(facts.where(F.col("n") >= HOT))
    cold = rows.join(hot.select(*on), on, "left_anti").join(facts.where(F.col("n") < HOT), on)
    return rows.join(hot, on).unionByName(cold)


def components(links: DataFrame, name: str = "components") -> DataFrame:
    """(node, component): the least node of each connected component, for nodes with links.

    Alternates two contractions, each a map-side combined minimum and one join, until the edges are
    stars; the edges are written to the shared folder after each round."""

    def digest(e: DataFrame) -> tuple:
        return tuple(e.agg(F.count("*"), F.bit_xor(F.xxhash64("a", "b"))).first())

    edges = materialize(links.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct(), name)
    seen = digest(edges)
    while True:
        both = edges.union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m"), F.count("*").alias("n")).select("a", F.least("a", "m").alias("m"), "n")
        large = join_hot(both, least, ["a"]).where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        down = large.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
        low = down.groupBy("a").agg(F.min("b").alias("m"))
        # Each node keeps its least neighbour; its other lower neighbours move to that one.
        small = down.join(low, "a").select(F.when(F.col("b") == F.col("m"), F.col("a")).otherwise(F.col("b")).alias("a"), F.col("m").alias("b"))
        edges = materialize(small.where("a <> b").distinct(), name)
        now = digest(edges)
        if now == seen:
            return edges.select(F.col("a").alias("node"), F.col("b").alias("component")).union(edges.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct())
        seen = now


def _texts(docs: DataFrame, ids: DataFrame, **columns: str) -> DataFrame:
    """The texts of some documents, as a table in the shared folder: their ids are broadcast if few,
    else both sides shuffle."""
    rows = id_text(docs, **columns)
    few = broadcast_if_small(ids.select(F.col("id").alias("doc_id")))
    return materialize(rows.join(few, "doc_id", "left_semi"), "texts")


def bounded(wide: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) whose bit counts let their sets link."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x, y = ([np.array(v, "i8").view("u8") for v in batch.column(k).to_pylist()] for k in (4, 5))
            both = (batch.column(2).to_numpy().astype("i8") + batch.column(3).to_numpy()).tolist()
            ok = pa.array([enough((n - apart(p, q)) // 2, n, percent) for p, q, n in zip(x, y, both, strict=True)], pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(ok), batch.column(1).filter(ok)], names=["a", "b"])

    return wide.select("a", "b", "a_size", "b_size", "a_bits", "b_bits").mapInArrow(run, "a long, b long")


def verified(pairs: DataFrame, texts: DataFrame, n: int, percent: int) -> DataFrame:
    """The pairs (a, b) whose sets link. Joins bring both texts; arrays of the last texts are kept."""
    both = pairs.join(texts.select(F.col("doc_id").alias("b"), F.col("text").alias("text_b")), "b").join(texts.select(F.col("doc_id").alias("a"), F.col("text").alias("text_a")), "a")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, np.ndarray] = {}

        def of(text: str) -> np.ndarray:
            if text not in held:
                if len(held) > 64:
                    held.clear()
                held[text] = shingles(text, n)
            return held[text]

        for batch in batches:
            left, right = batch.column(2).to_pylist(), batch.column(3).to_pylist()
            ok = pa.array([verify(of(x), of(y), percent) for x, y in zip(left, right, strict=True)], pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(ok), batch.column(1).filter(ok)], names=["a", "b"])

    return both.select("a", "b", "text_a", "text_b").mapInArrow(run, "a long, b long")


def _compare(key: tuple, table: pa.Table, percent: int) -> Iterator[tuple[int, np.ndarray]]:
    """For each row of a pair of tiles the later rows (or those of the other tile) whose bitmaps let them
    link, without pairs that share a lesser key of several tiles."""
    sizes, docs = table["size"].to_numpy(), table["doc"].to_numpy()
    each = [np.array(b, "i8").view("u8") for b in table["bits"].to_pylist()]
    words = min(map(len, each), default=CELLS // 64)
    bits = np.stack([fold(b, words) for b in each])
    sides = table["side"].to_numpy()
    one = key[1].as_py() == key[2].as_py()
    here = key[0].as_py()
    lesser = [frozenset(k for k in x if k < here) for x in table["keys"].to_pylist()]
    some = np.array([bool(x) for x in lesser])
    at = np.arange(len(sizes))
    for i in range(len(sizes)) if one else np.flatnonzero(sides == 0).tolist():
        rest = np.flatnonzero((at > i if one else sides == 1) & (docs != docs[i]))
        both = sizes[rest].astype("i8") + int(sizes[i])
        far = np.bitwise_count(bits[rest] ^ bits[i]).sum(axis=1).astype("i8")
        rest = rest[enough((both - far) // 2, both, percent)]
        if some[i] and len(rest):
            rest = rest[[not some[j] or lesser[i].isdisjoint(lesser[j]) for j in rest.tolist()]]
        if len(rest):
            yield i, rest


def tiles_to_verify(rows: DataFrame, percent: int) -> DataFrame:
    """key, t, u, doc: of each pair of tiles the documents of pairs that pass the bound; at most the
    documents of the two tiles."""

    def run(key: tuple, table: pa.Table) -> pa.Table:
        some: set[int] = set()
        for i, rest in _compare(key, table, percent):
            some.add(i)
            some.update(rest.tolist())
        docs = table["doc"].take(pa.array(sorted(some), pa.int64()))
        same = [pa.array([v.as_py()] * len(docs), pa.int64()) for v in key]
        return pa.table([*same, docs], names=["key", "t", "u", "doc"])

    return rows.select("key", "t", "u", "side", "size", "bits", "keys", "doc").groupBy("key", "t", "u").applyInArrow(run, "key long, t long, u long, doc long")


def tile_links(rows: DataFrame, n: int, percent: int) -> DataFrame:
    """All links within pairs of tiles, as numbers: doc and ``n``, the documents that it links with there;
    and links (a, b) enough to join the components, at most one for each document."""

    def run(key: tuple, table: pa.Table) -> pa.Table:
        docs, weights = table["doc"].to_pylist(), table["weight"].to_pylist()
        sets = shingle_sets(table["text"].to_pylist(), n)
        sizes = np.array([len(s) for s in sets], "i8")
        every, flat = np.unique(np.concatenate(sets), return_inverse=True)
        starts = np.cumsum(sizes) - sizes
        mark = np.zeros(len(every), "i8")
        # The texts of a repeated id are one document: each pair of documents counts once.
        met: set[tuple[int, int]] | None = set() if len(set(docs)) < len(docs) else None
        root = list(range(len(docs)))

        def top(i: int) -> int:
            while root[i] != i:
                root[i] = i = root[root[i]]
            return i

        degree: dict[int, int] = {}
        joined: list[tuple[int, int]] = []
        for i, rest in _compare(key, table, percent):
            if len(rest) > 8:
                mark[flat[starts[i] : starts[i] + sizes[i]]] = 1
                overlap = np.add.reduceat(mark[flat], starts)[rest]
                mark[:] = 0
                rest = rest[enough(overlap, sizes[rest] + sizes[i], percent)]
            else:
                rest = [j for j in rest.tolist() if verify(sets[i], sets[j], percent)]
            for j in map(int, rest):
                if met is not None:
                    pair = (min(docs[i], docs[j]), max(docs[i], docs[j]))
                    if pair in met:
                        continue
                    met.add(pair)
                degree[docs[i]] = degree.get(docs[i], 0) + weights[j]
                degree[docs[j]] = degree.get(docs[j], 0) + weights[i]
                x, y = top(i), top(j)
                if x != y:
                    root[x] = y
                    joined.append((docs[i], docs[j]))
        none = [None] * len(joined)
        return pa.table({"a": pa.array([a for a, _ in joined] + [None] * len(degree), pa.int64()), "b": pa.array([b for _, b in joined] + [None] * len(degree), pa.int64()), "doc": pa.array(none + list(degree), pa.int64()), "n": pa.array(none + list(degree.values()), pa.int64())})

    return rows.select("key", "t", "u", "side", "size", "bits", "keys", "doc", "weight", "text").groupBy("key", "t", "u").applyInArrow(run, "a long, b long, doc long, n long")


def link(docs: DataFrame, n: int = 3, percent: int = 90, tile_elements: int = 1 << 21, **columns: str) -> DataFrame:
    """doc_id, n_shingles, component_id, n_links."""
    spark = docs.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    sigs = materialize(signatures(docs, n, percent, parts, **columns), "signatures")
    facts = sigs.where("part IS NULL").select("doc_id", "n_shingles", "set_lo", "set_hi", "bits")
    nodes = facts.where("n_shingles > 0 AND doc_id IS NOT NULL").select(F.col("doc_id").alias("doc"), F.col("n_shingles").alias("size"), "set_lo", "set_hi", "bits")
    # Equal sets are linked through the least id that has them.
    sets = nodes.groupBy("set_lo", "set_hi").agg(F.min("doc").alias("a"), F.max("doc").alias("most"), F.count("*").alias("n")).where("a < most").drop("most")
    sets = materialize(sets, "sets")
    copies = materialize(join_hot(nodes.select("doc", "set_lo", "set_hi"), sets, ["set_lo", "set_hi"]).where("a <> doc").select("a", F.col("doc").alias("b")).distinct(), "copies")
    # A copy's place in the stars goes to the least id of its set.
    own = broadcast_if_small(copies.groupBy(F.col("b").alias("copy")).agg(F.min("a").alias("own")))
    stars = members(sigs.where("part IS NOT NULL"), parts)
    for end in ("leader", "doc"):
        stars = stars.join(own, stars[end] == F.col("copy"), "left").withColumn(end, F.coalesce("own", end)).drop("copy", "own")
    stars = materialize(stars.where("leader <> doc").distinct(), "members")
    weights = copies.groupBy("a").agg((F.count("*") + 1).alias("weight"))  # documents of a node, if several
    ends = materialize(stars.select("key", F.col("leader").alias("doc")).union(stars.select("key", "doc")).distinct(), "ends")
    keys = ends.groupBy("key").agg(F.count("*").alias("n"), F.bit_xor(F.xxhash64("doc")).alias("print"), F.bit_xor(F.xxhash64("doc", F.lit(3))).alias("print2"))
    # Keys with the very same documents are compared once.
    keys = materialize(keys.groupBy("n", "print", "print2").agg(F.min("key").alias("key")).select("key", "n"), "keys")
    ends = materialize(join_hot(ends, keys, ["key"]), "kept-ends")
    large = ends.where(F.col("n") >= SMALL_KEY)
    lists = materialize(large.groupBy("doc").agg(F.collect_set("key").alias("keys")), "lists")  # at most the keys of one set
    small = ends.where(F.col("n") < SMALL_KEY).select("key", "doc")
    pairs = small.select("key", F.col("doc").alias("a")).join(small.select("key", F.col("doc").alias("b")), "key").where("a < b").select("a", "b").distinct()
    side = lambda k: nodes.select(*(F.col(c).alias(f"{k}_{c}" if c != "doc" else k) for c in ("doc", "size", "set_lo", "set_hi", "bits")))
    wide = pairs.join(side("b"), "b").join(side("a"), "a").where("a_set_lo <> b_set_lo OR a_set_hi <> b_set_hi")
    pairs = bounded(wide, percent).distinct()
    pairs = pairs.join(lists.toDF("a", "a_keys"), "a", "left").join(lists.toDF("b", "b_keys"), "b", "left")
    pairs = materialize(pairs.where("NOT COALESCE(ARRAYS_OVERLAP(a_keys, b_keys), FALSE)").select("a", "b"), "pairs")
    ids = pairs.select(F.col("a").alias("id")).union(pairs.select(F.col("b").alias("id"))).distinct()
    links = materialize(verified(pairs, _texts(docs, ids, **columns), n, percent).distinct(), "links")
    both = links.union(links.select("b", "a")).toDF("doc", "other").join(weights.withColumnRenamed("a", "other"), "other", "left")
    degree = both.select("doc", F.coalesce("weight", F.lit(1)).alias("n"))
    links = links.union(copies)
    if large.take(1):
        todo = materialize(large.join(nodes.select("doc", "size", "bits"), "doc").join(lists, "doc").join(weights.withColumnRenamed("a", "doc"), "doc", "left").withColumn("weight", F.coalesce("weight", F.lit(1).cast("long"))), "large")
        # All sets of a key are of one band, so a tile's share of the elements is bounded. A power of
        # two, from the key's number of documents and the sizes of the band, the same for all its rows.
        per_tile = F.greatest(F.lit(16.0), F.least(F.lit(1024.0), tile_elements / F.pow(2, F.ceil(F.log2(F.col("top") + 1)))))
        top = todo.groupBy("key").agg(F.max("size").alias("top"), F.max("n").alias("n"))
        dealt = join_hot(todo.drop("n"), top, ["key"]).withColumn("tiles", F.pow(2, F.ceil(F.log2(F.greatest(F.lit(1.0), (F.col("n") + 1) / per_tile)))).cast("long"))
        dealt = dealt.withColumn("mine", F.pmod(F.xxhash64("doc", F.lit(1)), F.col("tiles"))).withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("tiles") - 1)))
        dealt = dealt.select("key", "doc", "size", "bits", "keys", "weight", F.least("mine", "other").alias("t"), F.greatest("mine", "other").alias("u"), F.when(F.col("mine") <= F.col("other"), 0).otherwise(1).alias("side"))
        chosen = materialize(tiles_to_verify(dealt, percent).distinct(), "tiles")
        if chosen.take(1):
            texts = _texts(docs, chosen.select(F.col("doc").alias("id")).distinct(), **columns).withColumnRenamed("doc_id", "doc")
            more = materialize(tile_links(dealt.join(chosen, ["key", "t", "u", "doc"], "left_semi").join(texts, "doc"), n, percent), "tile-links")
            links = links.union(more.where("a IS NOT NULL").select("a", "b"))
            degree = degree.union(more.where("doc IS NOT NULL").select("doc", "n"))
    comps = components(links)
    # A node's copies link with each other and with whatever the node links with.
    found = comps.select("node", "component").join(copies.groupBy(F.col("b").alias("node")).agg(F.min("a").alias("own")), "node", "left").withColumn("own", F.coalesce("own", "node"))
    each = degree.groupBy(F.col("doc").alias("own")).agg(F.sum("n").alias("others")).join(weights.withColumnRenamed("a", "own"), "own", "full")
    found = join_hot(found, each.withColumn("n", F.coalesce("weight", F.lit(1).cast("long"))), ["own"])  # each linked node has links or copies
    found = found.select(F.col("node").alias("doc_id"), F.col("component").alias("component_id"), (F.coalesce("others", F.lit(0)) + F.coalesce("weight", F.lit(1)) - 1).cast("long").alias("n_links"))
    rows = facts.select("doc_id", F.col("n_shingles").cast("long").alias("n_shingles")).join(found, "doc_id", "left")
    linked = F.col("n_shingles") > 0
    return rows.select("doc_id", "n_shingles", F.when(linked, F.coalesce("component_id", "doc_id")).otherwise(F.col("doc_id")).alias("component_id"), F.when(linked, F.coalesce("n_links", F.lit(0).cast("long"))).otherwise(F.lit(0).cast("long")).alias("n_links"))


def keep_one(docs: DataFrame, n: int = 3, percent: int = 90) -> DataFrame:
    """One document of each class, the one with the least id; documents with null ids or without words
    all stay. Of rows with equal id and text one stays; where an id has several texts, each of them
    is a document of its own, by id and then by a hash of the text, and goes only if it is itself linked."""
    ids = docs.select("doc_id").where("doc_id IS NOT NULL")
    if not ids.groupBy("doc_id").count().where("count > 1").take(1):
        gone = link(docs, n, percent).where("doc_id IS NOT NULL AND doc_id <> component_id").select(F.col("doc_id").alias("gone"))
        return docs.join(broadcast_if_small(gone), docs["doc_id"] == F.col("gone"), "left_anti")
    spark = docs.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    place = F.xxhash64("text")
    texts = docs.where("doc_id IS NOT NULL").select(F.col("doc_id").alias("own_id"), F.col("text").cast("string").alias("own_text")).distinct()
    # Numbers that follow the order of the ids: partitions are ranges of it.
    ordered = texts.withColumn("place", F.xxhash64("own_text")).repartitionByRange(parts, "own_id", "place").sortWithinPartitions("own_id", "place", "own_text")
    numbered = materialize(ordered.withColumn("number", F.monotonically_increasing_id()), "numbered")
    gone = link(numbered.select(F.col("number").alias("doc_id"), F.col("own_text").alias("text")), n, percent).where("doc_id <> component_id").select(F.col("doc_id").alias("number"))
    gone = numbered.join(broadcast_if_small(gone), "number", "left_semi").select("own_id", "place", "own_text")
    known = docs.where("doc_id IS NOT NULL").dropDuplicates(["doc_id", "text"])
    kept = known.join(gone, (F.col("own_id") == known["doc_id"]) & (F.col("place") == place) & F.col("own_text").eqNullSafe(known["text"]), "left_anti")
    return kept.unionByName(docs.where("doc_id IS NULL"))
