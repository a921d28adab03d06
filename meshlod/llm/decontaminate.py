"""Benchmark decontamination with a generalised suffix automaton over the words of the test items.

Texts lose their upper case (A to Z) and split into words of letters, digits and non-ASCII
characters. The automaton is built from the items word by word, each inserted from the root, so no
match crosses from one item to the next. Training words stream through it: the state and the length
of the longest suffix that is a substring of some item. A word outside the items' vocabulary leads
to the root, so only runs of known words as long as the shortest window are streamed. A window is
``window`` consecutive item words, or a whole item of fewer.

The items are dealt over blocks of about ``block_words`` words (a longer item is cut into pieces that
overlap by a window less one word), and tasks build an automaton for each block and write it to the
shared folder: about 150 bytes a word, so 75 MB for the default. The driver sees the files' names.
A worker keeps automata up to ``CACHE_BYTES``; beyond that each is read once for a whole Arrow batch.

A null text has no words; a null item has no window. Items with a null id are one item, written as the
empty string, beside one whose id is empty. Repeated rows are reported each; repeated items count
once. An empty table gives an empty one. A very long text streams through, its words held once.
"""

from __future__ import annotations

import hashlib
import pickle
import uuid
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import scratch
from .common import DROP, map_documents, open_fs, rewrite_documents

WINDOW = 10
KEEP = bytes(c if c >= 128 or chr(c) in "0123456789abcdefghijklmnopqrstuvwxyz" else c + 32 if 65 <= c <= 90 else 32 for c in range(256))

BLOCK_WORDS = 500_000
CACHE_BYTES = 1 << 28

_LOADED: dict[str, tuple[int, "Automaton"]] = {}


def words_of(text: str | None) -> list[bytes]:
    return (text or "").encode().translate(KEEP).split()


class Automaton:
    """States in flat arrays: suffix link, length, and the first transition (``word``, ``to``); ``more`` holds
    the further transitions of the few states that have them. The windows that end in a state are
    groups (``size``, items); ``near`` leads to the closest state upwards that has groups of its own."""

    def __init__(self, items: list[tuple[str | None, list[bytes]]], window: int = WINDOW):
        self.window = window
        self.words: dict[bytes, int] = {}
        self.link, self.length = array("i", [-1]), array("i", [0])
        self.word, self.to = array("i", [-1]), array("i", [0])
        self.more: dict[int, dict[int, int]] = {}
        names: dict[str | None, int] = {}
        coded = [(names.setdefault(name, len(names)), array("i", [self.words.setdefault(w, len(self.words)) for w in words])) for name, words in items]
        self.items = list(names)
        for _, sequence in coded:
            last = 0
            for w in sequence:
                last = self._extend(last, w)
        self._mark(coded)

    def _mark(self, coded: list[tuple[int, array]]) -> None:
        states, sizes, owners = array("i"), array("i"), array("i")
        self.shortest = self.window
        for item, sequence in coded:
            size = min(self.window, len(sequence))
            if not size:
                continue
            self.shortest = min(self.shortest, size)
            state = have = 0
            for k, w in enumerate(sequence):
                state, have = self.step(state, have, w)
                while self.length[self.link[state]] >= size:  # only the last ``size`` words count
                    state = self.link[state]
                have = min(have, size)
                if k + 1 >= size:
                    states.append(state)
                    sizes.append(size)
                    owners.append(item)
        rows = np.unique(np.stack([np.frombuffer(x, "i4") for x in (states, sizes, owners)]), axis=1) if states else np.zeros((3, 0), "i4")
        new = np.flatnonzero(np.concatenate([[True], (rows[:2, 1:] != rows[:2, :-1]).any(axis=0)])) if rows.size else np.zeros(0, "i8")
        self.size = array("i", rows[1, new].tolist())
        self.owner = rows[2]
        self.edge = array("q", [*new.tolist(), rows.shape[1]])
        self.group = array("i", np.searchsorted(rows[0, new], np.arange(len(self.link) + 1)).tolist())
        self.near = array("i", bytes(4 * len(self.link)))
        for state in np.argsort(np.frombuffer(self.length, "i4"), kind="stable").tolist()[1:]:
            self.near[state] = state if self.group[state] < self.group[state + 1] else self.near[self.link[state]]

    def _get(self, state: int, w: int) -> int:
        """Where ``w`` leads from a state; -1 if nowhere."""
        if self.word[state] == w:
            return self.to[state]
        more = self.more.get(state)
        return -1 if more is None else more.get(w, -1)

    def _set(self, state: int, w: int, to: int) -> None:
        if self.word[state] in (-1, w):
            self.word[state], self.to[state] = w, to
        else:
            self.more.setdefault(state, {})[w] = to

    def _new(self, length: int, link: int, like: int = -1) -> int:
        """A new state, with the transitions of the state ``like``."""
        state = len(self.link)
        self.link.append(link)
        self.length.append(length)
        self.word.append(-1 if like < 0 else self.word[like])
        self.to.append(0 if like < 0 else self.to[like])
        if like in self.more:
            self.more[state] = dict(self.more[like])
        return state

    def _split(self, state: int, w: int, target: int) -> int:
        """A copy of ``target`` for the shorter substrings, which ``state`` reaches by ``w``."""
        copy = self._new(self.length[state] + 1, self.link[target], target)
        self.link[target] = copy
        while state >= 0 and self._get(state, w) == target:
            self._set(state, w, copy)
            state = self.link[state]
        return copy

    def _extend(self, last: int, w: int) -> int:
        known = self._get(last, w)
        if known >= 0:
            return known if self.length[known] == self.length[last] + 1 else self._split(last, w, known)
        fresh = self._new(self.length[last] + 1, 0)
        state = last
        while state >= 0 and self._get(state, w) < 0:
            self._set(state, w, fresh)
            state = self.link[state]
        if state >= 0:
            target = self._get(state, w)
            self.link[fresh] = target if self.length[target] == self.length[state] + 1 else self._split(state, w, target)
        return fresh

    def step(self, state: int, have: int, w: int) -> tuple[int, int]:
        """The longest suffix that still matches after one more word."""
        to = self._get(state, w)
        while to < 0 and state:
            state = self.link[state]
            have = self.length[state]
            to = self._get(state, w)
        return (0, 0) if to < 0 else (to, have + 1)

    def matches(self, words: list[bytes]) -> Iterator[tuple[int, int, int]]:
        """(start, end, group) of every window that ends somewhere in the words."""
        if len(words) < self.shortest or not self.words:
            return
        get = self.words.get
        codes = np.fromiter((get(w, -1) for w in words), "i4", len(words))
        known = np.flatnonzero(np.diff(np.concatenate([[0], (codes >= 0).view("i1"), [0]])))
        for begin, end in known.reshape(-1, 2).tolist():
            if end - begin < self.shortest:
                continue
            state = have = 0
            for k, w in enumerate(codes[begin:end].tolist(), begin):
                state, have = self.step(state, have, w)
                if have >= self.shortest:
                    at = self.near[state]
                    while at > 0:
                        for g in range(self.group[at], self.group[at + 1]):
                            if self.size[g] <= have:
                                yield k + 1 - self.size[g], k + 1, g
                        at = self.near[self.link[at]]

    def names(self, groups: set[int]) -> set[str | None]:
        return {self.items[i] for g in groups for i in self.owner[self.edge[g] : self.edge[g + 1]].tolist()}


def hits(automata: list[Automaton], words: list[bytes]) -> tuple[np.ndarray, set[str | None]]:
    """Which words stand in a window, and the items whose windows occur."""
    edge = np.zeros(len(words) + 1, "i4")
    names: set[str | None] = set()
    for automaton in automata:
        groups: set[int] = set()
        for begin, end, group in automaton.matches(words):
            edge[begin] += 1
            edge[end] -= 1
            groups.add(group)
        names |= automaton.names(groups)
    return np.cumsum(edge[:-1]) > 0, names


def build_blocks(benchmark: DataFrame, window: int = WINDOW, block_words: int = BLOCK_WORDS, id_col: str = "item_id", text_col: str = "text") -> list[str]:
    """Write an automaton for each block of about ``block_words`` words to the shared folder; their URIs."""
    spark = benchmark.sparkSession
    base = scratch(spark, "automata")
    step = max(1, block_words - window + 1)

    def pieces(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for item, text in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                words = words_of(text)
                parts = [words[k : k + step + window - 1] for k in range(0, max(1, len(words) - window + 1), step)] if words else []
                if parts:
                    yield pa.RecordBatch.from_arrays([pa.array([item] * len(parts), pa.string()), pa.array([b" ".join(p) for p in parts], pa.binary()), pa.array([len(p) for p in parts], pa.int64())], names=["item", "words", "n"])

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[str | None, list[bytes]]] = []
        current = None
        fs, folder = open_fs(base)

        def save() -> pa.RecordBatch:
            fs.create_dir(folder, recursive=True)
            name = f"{current}-{uuid.uuid4().hex}.zz"  # only the attempt that succeeds names its file
            with fs.open_output_stream(f"{folder}/{name}") as sink:
                sink.write(zlib.compress(pickle.dumps(Automaton(held, window), 5), 1))
            held.clear()
            return pa.RecordBatch.from_arrays([pa.array([f"{base}/{name}"])], names=["uri"])

        for batch in batches:
            for block, item, words in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if block != current and held:
                    yield save()
                current = block
                held.append((item, words.split()))
        if held:
            yield save()

    rows = benchmark.select(F.col(f"`{id_col}`").cast("string").alias("item"), F.col(f"`{text_col}`").cast("string").alias("text"))
    rows = rows.mapInArrow(pieces, "item string, words binary, n long").dropDuplicates(["item", "words"])
    total = rows.agg(F.sum("n")).first()[0] or 0
    n = max(1, -(-total // block_words))
    dealt = rows.select(F.pmod(F.xxhash64("item", "words"), F.lit(n)).alias("block"), "item", "words")
    found = dealt.repartition(min(n, 4096), "block").sortWithinPartitions("block", "item", "words").mapInArrow(build, "uri string").collect()
    return sorted(r.uri for r in found)


def load(uri: str) -> Automaton:
    """The automaton of a block; a worker keeps the last ones, up to ``CACHE_BYTES``."""
    if uri not in _LOADED:
        fs, path = open_fs(uri)
        with fs.open_input_stream(path) as source:
            raw = zlib.decompress(source.read())
        while _LOADED and len(raw) + sum(n for n, _ in _LOADED.values()) > CACHE_BYTES:
            _LOADED.pop(next(iter(_LOADED)))
        _LOADED[uri] = len(raw), pickle.loads(raw)
    return _LOADED[uri][1]


def batch_hits(texts: list, blocks: list[str]) -> Iterator[tuple[list[bytes], np.ndarray, set[str | None]]]:
    """Words, hits and items of each text. A single block streams; of several, each is loaded once for all
    texts, whose words are split anew for each."""
    if len(blocks) <= 1:
        for text in texts:
            words = words_of(text)
            yield words, *hits([load(uri) for uri in blocks], words)
        return
    found: list[tuple[np.ndarray, set]] = []
    for uri in blocks:
        automaton = load(uri)
        for i, text in enumerate(texts):
            hit, names = hits([automaton], words_of(text))
            if i == len(found):
                found.append((hit, names))
            else:
                found[i][0].__ior__(hit)
                found[i][1].update(names)
    for text, (hit, names) in zip(texts, found, strict=True):
        yield words_of(text), hit, names


#: Texts of a whole Arrow batch go through a block together.
WHOLE_BATCH = 1 << 30


def report(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, block_words: int = BLOCK_WORDS) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated: one narrow pass."""
    blocks = build_blocks(benchmark, window, block_words)

    def rows(texts: list) -> dict[str, list]:
        out: dict[str, list] = {k: [] for k in ("n_words", "n_hit", "n_items", "items_sha256", "contaminated")}
        for words, hit, names in batch_hits(texts, blocks):
            out["n_words"].append(len(words))
            out["n_hit"].append(int(hit.sum()))
            out["n_items"].append(len(names))
            out["items_sha256"].append(hashlib.sha256(",".join(sorted(x or "" for x in names)).encode()).hexdigest())
            out["contaminated"].append(bool(hit.any()))
        return out

    return map_documents(docs, rows, "n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean", step=WHOLE_BATCH if len(blocks) > 1 else 1024)


def cut(text: str, hit: np.ndarray) -> str:
    """The text without the hit words and what stands between them."""
    raw = text.encode()
    spaced = np.frombuffer(raw.translate(KEEP), "u1") != 32
    edges = np.flatnonzero(np.diff(np.concatenate([[0], spaced.view("i1"), [0]])))
    begins, ends = edges[::2], edges[1::2]
    runs = np.flatnonzero(np.diff(np.concatenate([[0], hit.view("i1"), [0]]))).reshape(-1, 2)
    parts, at = [], 0
    for a, b in runs.tolist():
        parts.append(raw[at : begins[a]])
        at = int(ends[b - 1])
    return b"".join([*parts, raw[at:]]).decode()


def remove(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, coverage: float = 0.5, block_words: int = BLOCK_WORDS) -> DataFrame:
    """All documents with the spans that hold a window cut out; a document more than ``coverage`` of
    whose words are hit goes. Other documents stay as they are."""
    blocks = build_blocks(benchmark, window, block_words)

    def clean(texts: list) -> list:
        out = []
        for text, (words, hit, _) in zip(texts, batch_hits(texts, blocks), strict=True):
            if not hit.any():
                out.append(text)
            else:
                out.append(DROP if hit.sum() > coverage * len(words) else cut(text, hit))
        return out

    return rewrite_documents(docs, clean, step=WHOLE_BATCH if len(blocks) > 1 else 1024)
