"""Language identification by interpolated Kneser-Ney character models in sorted hash arrays.

Letters are lower-cased and mapped to codes, every run of other characters to one blank. Every letter
of the training sample has its own code (those unseen share one): 6 bits where the alphabet fits, else
16. Counts of packed character n-grams come from a sample of labelled documents whose size is bounded
by ``train_docs`` for each language, of which there are ``MAX_LANGUAGES`` at most (the commonest; ties by
name). All languages share sorted arrays of n-gram hashes; beside each hash stand the interpolated
log-probabilities and back-off weights of every language, so one search serves all of them. The
language with the lowest cross-entropy per character wins, of equal ones the first by name. A second
bounded sample, disjoint from the first, sets the temperature of the score and, for each language, how
much cross-entropy a text of a given length may have before it is rejected.

Null texts and texts without letters get ``und``, score 0, rejected. Empty training data: all ``und``.
An empty table gives an empty one. Repeated rows are predicted each and count once in a sample. A very
long text is scored as a whole, in windows of bounded size: beside the text a task holds some bytes a
character.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import materialize
from .common import DROP, map_documents, rewrite_documents

BITS = 6
WIDE_BITS = 16
TRAIN_DOCS = 1500
CALIBRATION_DOCS = 500
MAX_LANGUAGES = 500
WINDOW = 1 << 18  # characters that are scored at a time
CUT = 1 << 16  # characters of a text that are coded at a time
MULTIPLIER = np.uint32(2654435761)  # Fibonacci hashing: a bijection of 32-bit keys
WIDE_MULTIPLIER = np.uint64(0x9E3779B97F4A7C15)  # and of 64-bit keys

_LUT: dict[str, np.ndarray] = {}


def bits_of(letters: str) -> int:
    """Bits of a letter's code: 0 is the blank, the last code stands for unseen letters."""
    return BITS if len(letters) <= (1 << BITS) - 2 else WIDE_BITS


def hashed(keys: np.ndarray, bits: int) -> np.ndarray:
    return keys.astype("u4") * MULTIPLIER if bits == BITS else keys.astype("u8") * WIDE_MULTIPLIER


def code_table(letters: str) -> np.ndarray:
    """Code of every code point: 0 for what isn't a letter. Both small sigmas are one letter, so that a
    text may be lower-cased in pieces."""
    if letters not in _LUT:
        other = (1 << bits_of(letters)) - 1
        lut = np.fromiter((other if chr(c).isalpha() else 0 for c in range(0x110000)), "u1" if other < 256 else "u2", 0x110000)
        for k, c in enumerate(letters):
            lut[ord(c)] = k + 1
        lut[0x3C2] = lut[0x3C3]
        _LUT.clear()
        _LUT[letters] = lut
    return _LUT[letters]


def code_points(texts: list) -> np.ndarray:
    """Code points of the lower-cased texts, each after a line feed."""
    return np.frombuffer("".join("\n" + (t or "").lower() for t in texts).encode("utf-32-le", "surrogatepass"), "<u4")


def kept_codes(texts: list, letters: str) -> tuple[np.ndarray, np.ndarray]:
    """Codes of the characters that count (a blank for each run of others), each text after a blank of its
    own, and the number of them before each text."""
    lut = code_table(letters)
    parts, ends = [], [0]
    blank = np.zeros(1, lut.dtype)
    for text in texts:
        held, last = [blank], True
        for k in range(0, len(text or ""), CUT):
            codes = lut[np.frombuffer(text[k : k + CUT].lower().encode("utf-32-le", "surrogatepass"), "<u4")]
            some = codes != 0
            some[1:] |= codes[:-1] != 0
            some[0] |= not last
            last = codes[-1] == 0
            held.append(codes[some])
        parts += held
        ends.append(ends[-1] + sum(map(len, held)))
    return np.concatenate(parts) if parts else blank[:0], np.array(ends, "i8")


def window_grams(codes: np.ndarray, starts: np.ndarray, a: int, b: int, order: int, bits: int) -> np.ndarray:
    """Packed n-grams that end at the codes from ``a`` to ``b``; contexts that would reach into the text before
    (``starts``: where texts begin) are blanks."""
    kind = np.uint32 if bits == BITS else np.uint64
    front = max(0, a - order + 1)
    kept = codes[front:b].astype(kind)
    first, last = np.searchsorted(starts, [a, b - 1], "right")
    own = starts[first - 1 : last]
    at = np.arange(a, b) - np.repeat(own, np.diff(np.concatenate([[a], own[1:], [b]])))
    keys = kept[a - front :].copy()
    for back in range(1, order):
        shifted = np.zeros(b - a, kind)
        have = max(0, back - (a - front))  # the very first codes have nothing before them
        shifted[have:] = kept[a - front - back + have : len(kept) - back] if len(kept) > back else 0
        shifted[at < back] = 0
        keys |= shifted << kind(bits * back)
    return keys


def grams(texts: list, letters: str, order: int) -> tuple[np.ndarray, np.ndarray]:
    """Packed n-grams ending at each kept character, and the number of kept characters before each text.
    A text starts with a blank of its own; contexts that would reach into the text before are blanks."""
    codes, ends = kept_codes(texts, letters)
    if not len(codes):
        return codes.astype("u4" if bits_of(letters) == BITS else "u8"), ends
    return window_grams(codes, ends[:-1], 0, len(codes), order, bits_of(letters)), ends


@dataclass
class Level:
    hashes: np.ndarray  # sorted
    logp: np.ndarray  # of each n-gram in each language
    backoff: np.ndarray  # log weight of the n-gram as a context


@dataclass
class Model:
    languages: list[str]
    letters: str
    order: int
    levels: list[Level]  # by order, from 1
    temperature: float = 1.0
    centre: np.ndarray | None = None
    spread: np.ndarray | None = None
    slack: float = 0.75

    def losses(self, texts: list) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Cross-entropy (nats a character) of each text in each language, characters, letters."""
        codes, ends = kept_codes(texts, self.letters)
        starts, sizes = ends[:-1], np.diff(ends)
        sums = np.zeros((len(texts), len(self.languages)))
        letters = np.zeros(len(texts), "i8")
        for a in range(0, len(codes), WINDOW):
            b = min(len(codes), a + WINDOW)
            total = self.scores(window_grams(codes, starts, a, b, self.order, bits_of(self.letters)))
            first, last = np.searchsorted(starts, [a, b - 1], "right")
            cuts = np.concatenate([[a], starts[first:last]]) - a
            sums[first - 1 : last] += np.add.reduceat(total, cuts, axis=0, dtype="f8")
            letters[first - 1 : last] += np.add.reduceat(codes[a:b] != 0, cuts, dtype="i8")
        return -sums / np.maximum(sizes, 1)[:, None], sizes, letters

    def scores(self, keys: np.ndarray) -> np.ndarray:
        """Log-probabilities of n-grams in each language."""
        bits = bits_of(self.letters)
        kind = keys.dtype.type
        total = np.zeros((len(keys), len(self.languages)), "f4")
        left = np.arange(len(keys))
        for n in range(self.order, 0, -1):
            level = self.levels[n - 1]
            own = hashed(keys[left] & kind((1 << bits * n) - 1), bits)
            at = np.minimum(np.searchsorted(level.hashes, own), len(level.hashes) - 1)
            hit = level.hashes[at] == own
            total[left[hit]] += level.logp[at[hit]]
            left = left[~hit]
            if n > 1 and len(left):  # weigh down by the context, where it is known
                context = self.levels[n - 2]
                own = hashed(keys[left] >> kind(bits) & kind((1 << bits * (n - 1)) - 1), bits)
                at = np.minimum(np.searchsorted(context.hashes, own), len(context.hashes) - 1)
                known = context.hashes[at] == own
                total[left[known]] += context.backoff[at[known]]
        return total

    def predict(self, texts: list) -> dict[str, list]:
        loss, sizes, letters = self.losses(texts)
        best = loss.argmin(axis=1)
        lowest = loss[np.arange(len(best)), best]
        odds = np.exp(-(loss - lowest[:, None]) * (np.maximum(sizes, 1) * self.temperature)[:, None])
        score = 1 / odds.sum(axis=1)
        limit = self.centre[best] + self.slack + 6 * self.spread[best] / np.sqrt(np.maximum(sizes, 1))
        ok = letters > 0
        return {
            "lang_pred": [self.languages[k] if good else "und" for k, good in zip(best.tolist(), ok.tolist(), strict=True)],
            "score": np.where(ok, score, 0.0).tolist(),
            "loss": [x if good else None for x, good in zip(lowest.tolist(), ok.tolist(), strict=True)],
            "rejected": (~ok | (lowest > limit)).tolist(),
        }


def kneser_ney(keys: np.ndarray, counts: np.ndarray, order: int, bits: int = BITS, codes: int = 0) -> list[Level]:
    """Interpolated models of every language from the counts (n-grams x languages) of the highest order.

    Lower orders use continuation counts: in how many different left contexts an n-gram stands. The
    lowest is interpolated with the uniform distribution over all codes, ``codes`` letters and the blank
    and the code of unseen letters (0: as many as the bits hold)."""
    every = np.arange(1 << bits) if not codes else np.append(np.arange(codes + 1), (1 << bits) - 1)
    keys = keys.astype("u8")
    shift = np.uint64(bits)
    mask = lambda n: np.uint64((1 << bits * n) - 1)
    by_order = {order: (keys, counts.astype("f8"))}
    for n in range(order - 1, 0, -1):
        above, c = by_order[n + 1]
        low, inverse = np.unique(above & mask(n), return_inverse=True)
        seen = np.zeros((len(low), c.shape[1]))
        np.add.at(seen, inverse, c > 0)
        by_order[n] = low, seen
    levels, below = [], None
    for n in range(1, order + 1):
        grams_n, c = by_order[n]
        one, two = (c == 1).sum(axis=0), (c == 2).sum(axis=0)
        discount = np.where(one > 0, one / np.maximum(one + 2.0 * two, 1), 0.5).clip(0.05, 0.95)
        prefix, inverse = np.unique(grams_n >> shift, return_inverse=True)
        total, kinds = np.zeros((len(prefix), c.shape[1])), np.zeros((len(prefix), c.shape[1]))
        np.add.at(total, inverse, c)
        np.add.at(kinds, inverse, c > 0)
        # A context that a language never saw passes its whole mass on.
        gamma = np.where(total > 0, discount * kinds / np.maximum(total, 1), 1.0)
        if n == 1:
            lower = np.full(c.shape, 1 / len(every))
        else:
            lower = below[1][np.searchsorted(below[0], grams_n & mask(n - 1))]
        p = np.maximum(c - discount, 0) / np.maximum(total, 1)[inverse] + gamma[inverse] * lower
        if n == 1:  # every code gets a probability
            full = gamma[0] / len(every) * np.ones((len(every), c.shape[1]))
            full[np.searchsorted(every, grams_n)] = p
            grams_n, p = every.astype("u8"), full
        levels.append([grams_n, p, None])
        if n > 1:  # back-off weights belong to the contexts, which are n-grams of the order below
            weight = np.ones((len(levels[n - 2][0]), c.shape[1]))
            at = np.searchsorted(levels[n - 2][0], prefix).clip(0, len(weight) - 1)
            known = levels[n - 2][0][at] == prefix
            weight[at[known]] = gamma[known]
            levels[n - 2][2] = weight
        below = grams_n, p
    out = []
    for grams_n, p, weight in levels:
        own = hashed(grams_n, bits)
        order_by = np.argsort(own)
        out.append(Level(own[order_by], np.log(p[order_by]).astype("f4"), np.log(weight[order_by] if weight is not None else np.ones_like(p)).astype("f4")))
    return out


def sample(docs: DataFrame, per_language: int, counts: DataFrame, part: int) -> DataFrame:
    """About ``per_language`` documents of each language, chosen by a hash of id and text; ``part`` 0 and 1
    never share a document. The bound holds at every size of the table; repeated rows are one."""
    room = 1 << 30
    spot = F.pmod(F.xxhash64("doc_id", "text", F.lit(7)), F.lit(room))
    width = F.floor(F.lit(room / 2) * F.least(F.lit(1.0), F.lit(float(per_language)) / F.col("n")))
    rows = docs.withColumn("spot", spot).join(F.broadcast(counts), "lang")
    begin = part * (room // 2)
    return rows.where((F.col("spot") >= begin) & (F.col("spot") < begin + width)).select("doc_id", "text", "lang", "spot").dropDuplicates(["lang", "doc_id", "spot"])


def train(labelled: DataFrame, order: int = 4, train_docs: int = TRAIN_DOCS, calibration_docs: int = CALIBRATION_DOCS, max_languages: int = MAX_LANGUAGES) -> Model:
    """Fit on ``labelled`` (doc_id, text, lang): one count of languages, two bounded samples."""
    labelled = labelled.where("lang IS NOT NULL AND text IS NOT NULL")
    spark = labelled.sparkSession
    found = labelled.groupBy("lang").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "lang").limit(max_languages).collect()
    counts = spark.createDataFrame([(r.lang, r.n) for r in found], "lang string, n long")
    languages = sorted(r.lang for r in found)
    if not languages:
        return Model([], "", order, [])
    number = {lang: k for k, lang in enumerate(languages)}
    # Half of the hash range serves each sample, so both bounds are doubled against that half.
    training = materialize(sample(labelled, 2 * train_docs, counts, 0).select("text", "lang"), "training")
    held = sample(labelled, 2 * calibration_docs, counts, 1)

    def letters_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            points = np.concatenate([code_points([t[k : k + CUT]]) for t in batch.column(0).to_pylist() for k in range(0, max(1, len(t)), CUT)])
            got = np.unique(points)
            yield pa.RecordBatch.from_arrays([pa.array(got, pa.int64())], names=["point"])

    points = training.select("text").mapInArrow(letters_of, "point long").distinct().collect()  # code points at most
    letters = "".join(sorted({"\u03c3" if r.point == 0x3C2 else chr(r.point) for r in points if chr(r.point).isalpha()})[: (1 << WIDE_BITS) - 2])
    bits = bits_of(letters)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            langs = batch.column(1).to_pylist()
            for lang in sorted(set(langs)):
                keys, _ = grams([t for t, x in zip(batch.column(0).to_pylist(), langs, strict=True) if x == lang], letters, order)
                got, n = np.unique(keys, return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(got), number[lang]), pa.int32()), pa.array(got.astype("u8").view("i8"), pa.int64()), pa.array(n, pa.int64())], names=["l", "k", "n"])

    # The sample is bounded, and so is what it counts.
    rows = training.mapInArrow(count, "l int, k long, n long").groupBy("l", "k").agg(F.sum("n").alias("n")).toArrow()
    key = rows["k"].to_numpy().view("u8")
    keys, at = np.unique(key, return_inverse=True)
    if not len(keys):
        return Model([], "", order, [])
    table = np.zeros((len(keys), len(languages)))
    table[at, rows["l"].to_numpy()] = rows["n"].to_numpy()
    model = Model(languages, letters, order, kneser_ney(keys, table, order, bits, len(letters)))
    calibrate(model, held.select("text", "lang"), number)
    return model


def calibrate(model: Model, held: DataFrame, number: dict[str, int]) -> None:
    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            loss, sizes, letters = model.losses(batch.column(0).to_pylist())
            want = np.array([number[x] for x in batch.column(1).to_pylist()], "i4")
            ok = letters > 0
            yield pa.RecordBatch.from_arrays([pa.array(want[ok], pa.int32()), pa.array(sizes[ok], pa.int64()), pa.array(loss[ok].tolist(), pa.list_(pa.float64()))], names=["want", "size", "loss"])

    rows = held.mapInArrow(score, "want int, size long, loss array<double>").collect()  # bounded by the sample
    k = len(model.languages)
    model.centre, model.spread = np.full(k, 20.0), np.zeros(k)
    if not rows:
        return
    want = np.array([r.want for r in rows])
    size = np.array([r.size for r in rows], "f8")
    loss = np.array([r.loss for r in rows])
    own = loss[np.arange(len(rows)), want]
    for lang in range(k):
        if (mine := want == lang).any():
            model.centre[lang] = np.average(own[mine], weights=size[mine])
            model.spread[lang] = max(0.5, float(np.sqrt(np.mean((own[mine] - model.centre[lang]) ** 2 * size[mine]))))
    grid = [2.0**-e for e in range(9)]

    def cost(t: float) -> float:
        z = -(loss - loss.min(axis=1, keepdims=True)) * (size * t)[:, None]
        z = z[np.arange(len(z)), want] - np.log(np.exp(z).sum(axis=1))
        return float(-np.maximum(z, -50).mean())

    model.temperature = min(grid, key=lambda t: (round(cost(t), 9), -t))


def is_training() -> F.Column:
    return F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(5)) != 0


def labelled_documents(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang"))


def identify(docs: DataFrame, model: Model, **columns: str) -> DataFrame:
    """doc_id, lang_pred, score, loss, rejected: one narrow pass over whole texts."""

    def rows(texts: list) -> dict[str, list]:
        out: dict[str, list] = {"lang_pred": [], "score": [], "loss": [], "rejected": []}
        for k in range(0, len(texts), 128):
            part = texts[k : k + 128]
            got = model.predict(part) if model.languages else {"lang_pred": ["und"] * len(part), "score": [0.0] * len(part), "loss": [None] * len(part), "rejected": [True] * len(part)}
            for k, v in got.items():
                out[k] += v
        return out

    return map_documents(docs, rows, "lang_pred string, score double, loss double, rejected boolean", **columns)


def held_out_predictions(docs: DataFrame) -> DataFrame:
    rows = labelled_documents(docs)
    model = train(rows.where(is_training()))
    return identify(docs, model).withColumn("held_out", ~is_training()).select("doc_id", "held_out", "lang_pred", "score", "loss", "rejected")


def keep_identified(docs: DataFrame) -> DataFrame:
    """The documents whose language is told; those that the models reject go."""
    model = train(labelled_documents(docs))

    def clean(texts: list) -> list:
        rejected = model.predict(texts)["rejected"] if model.languages else [True] * len(texts)
        return [DROP if bad else text for text, bad in zip(texts, rejected, strict=True)]

    return rewrite_documents(docs, clean, step=128)
