"""Secret scans: fixed patterns, and a battery of randomness tests under false-discovery control.

Runs of 20 or more key characters that mix letter cases or letters and digits are candidates. The
encoding of a candidate is the smallest of the known alphabets that holds it; against uniform draws
from that alphabet it is tested for uniform letters and uniform letter classes (chi-squared), for
the number of runs above and below the alphabet's middle, and for serial correlation. Fisher's
method joins the four p-values to one, which is uniform for true random strings and small for words.

For each (encoding, length band), a histogram of these p-values over the WHOLE corpus tells how many
random strings there are (the flat part above one half) and so how many of the candidates over any
threshold are not. The threshold of a band is the least at which that share stays below ``alpha``;
bands too short to tell words from keys get a threshold which nothing passes. The histogram has a
fixed number of cells whatever the data's size; it is all that the driver sees.

A null text counts as empty. Null ids and repeated rows are kept as they are: each row is scanned. An
empty table gives an empty one. Equal p-values pass or fail together. A very long text or token is
scanned as a whole, in time and memory in proportion to its length.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import id_text, map_documents, rewrite_documents

# The base kinds, in the order in which they are listed, and their patterns.
KINDS = ("assign", "access", "hex")
KEYWORD = r"(?:[pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY])"
ASSIGN = re.compile(KEYWORD + r"""["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"(?<![0-9a-f])[0-9a-f]{24,}")
CANDIDATE = re.compile(r"[A-Za-z0-9+/_=-]{20,}")
DIGIT, LETTER, SMALL, CAPITALS = (re.compile(x) for x in ("[0-9]", "[A-Za-z]", "[a-z]", "[A-Z](?:[^A-Z]*[A-Z]){2}"))
# Every assignment holds one of these characters after its keyword; most texts hold neither.
ASSIGNED = re.compile(r"[:=]")

# Alphabets from the smallest; the order of an alphabet's letters is that of its code.
DIGITS, LOWER, UPPER = "0123456789", "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
ENCODINGS = {
    "hex": DIGITS + "abcdef",
    "HEX": DIGITS + "ABCDEF",
    "base32": UPPER + "234567",
    "lower36": DIGITS + LOWER,
    "upper36": DIGITS + UPPER,
    "base62": UPPER + LOWER + DIGITS,
    "base64": UPPER + LOWER + DIGITS + "+/",
    "base64url": UPPER + LOWER + DIGITS + "-_",
}
BINS = 64
BANDS = (20, 24, 32, 40, 48, 64, 96, 128)


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind's number, end) of the base kinds, by start, then kind."""
    found = []
    if ASSIGNED.search(text):
        found += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if m.end(1) - m.start(1) >= 6]
    if "AKIA" in text:
        found += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 20]
    found += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return sorted(found)


def normal_tail(z: float) -> float:
    return math.erfc(z / math.sqrt(2)) / 2


def chi2_tail(x: float, df: int) -> float:
    """Upper tail of chi-squared by the cube-root normal form; exact enough for one degree up."""
    if x <= 0:
        return 1.0
    if df % 2 == 0 and df <= 16:
        term = total = math.exp(-x / 2)
        for k in range(1, df // 2):
            term *= x / 2 / k
            total += term
        return min(1.0, total)
    return normal_tail(((x / df) ** (1 / 3) - (1 - 2 / (9 * df))) / math.sqrt(2 / (9 * df)))


def _letter_tables() -> tuple[np.ndarray, dict[str, np.ndarray]]:
    """Each byte's class (1 digit, 2 lower, 4 upper, 8 other) and its code in each alphabet (-1: none)."""
    classes = np.full(256, 8, "u1")
    for bit, letters in ((1, DIGITS), (2, LOWER), (4, UPPER)):
        classes[np.frombuffer(letters.encode(), "u1")] = bit
    codes = {}
    for name, alphabet in ENCODINGS.items():
        codes[name] = np.full(256, -1, "i2")
        codes[name][np.frombuffer(alphabet.encode(), "u1")] = np.arange(len(alphabet))
    return classes, codes


CLASSES, CODES = _letter_tables()


def encoding_of(token: str) -> str | None:
    letters = set(token.rstrip("="))
    return next((name for name, alphabet in ENCODINGS.items() if letters <= set(alphabet)), None)


def battery(token: str) -> tuple[str, float] | None:
    """The inferred encoding and the joint p-value of "drawn at random"; None if no alphabet holds it."""
    name = encoding_of(token)
    if name is None:
        return None
    alphabet = ENCODINGS[name]
    raw = np.frombuffer(token.rstrip("=").encode(), "u1")
    n, k = len(raw), len(alphabet)
    code = CODES[name][raw].astype("i8")
    counts = np.bincount(code, minlength=k)
    p_letters = chi2_tail(float((counts.astype("f8") ** 2).sum() * k / n - n), k - 1)
    kinds, own = CLASSES[raw], CLASSES[np.frombuffer(alphabet.encode(), "u1")]
    shares = [(int((kinds == bit).sum()), float((own == bit).mean())) for bit in (1, 2, 4, 8)]
    shares = [(o, s) for o, s in shares if s]
    p_classes = chi2_tail(sum((o - n * s) ** 2 / (n * s) for o, s in shares), len(shares) - 1) if len(shares) > 1 else 1.0
    high = code >= k // 2
    above = int(high.sum())
    below = n - above
    if above and below:
        runs = 1 + int((high[1:] != high[:-1]).sum())
        mean = 1 + 2 * above * below / n
        spread = math.sqrt(max((mean - 1) * (mean - 2) / (n - 1), 1e-9))
        p_runs = min(1.0, 2 * normal_tail(abs(runs - mean) / spread))
    else:
        p_runs = 2.0 ** max(1 - n, -1000)
    centred = code - code.mean()
    around = float((centred**2).sum())
    p_serial = min(1.0, 2 * normal_tail(abs(float((centred[1:] * centred[:-1]).sum()) / around) * math.sqrt(n))) if around else 0.0
    parts = [max(p, 1e-300) for p in (p_letters, p_classes, p_runs, p_serial)]
    return name, chi2_tail(-2 * sum(map(math.log, parts)), 2 * len(parts))


def candidates(text: str) -> list[tuple[int, int, str, int, float]]:
    """(start, end, encoding, length band, p) of the runs that may be keys."""
    found = []
    for m in CANDIDATE.finditer(text):
        token = m.group().rstrip("=")
        if len(token) < BANDS[0] or not (DIGIT.search(token) and LETTER.search(token) or SMALL.search(token) and CAPITALS.search(token, 1)):
            continue
        if (got := battery(token)) is not None:
            found.append((m.start(), m.end(), got[0], max(b for b in BANDS if b <= len(token)), got[1]))
    return found


def histogram(docs: DataFrame, **columns: str) -> list[tuple[str, int, int, int]]:
    """Counts of (encoding, length band, p-value bin) over all documents: at most 8 x 8 x 64 rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: dict[tuple, int] = {}
        for batch in batches:
            for text in batch.column(0).to_pylist():
                for _, _, name, band, p in candidates(text or ""):
                    key = name, band, min(BINS - 1, int(p * BINS))
                    counts[key] = counts.get(key, 0) + 1
        rows = [(*k, n) for k, n in counts.items()] or [("", 0, 0, 0)]
        yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows, strict=True), (pa.string(), pa.int32(), pa.int32(), pa.int64()), strict=True)], names=["encoding", "band", "bin", "n"])

    rows = id_text(docs, **columns).select("text").mapInArrow(run, "encoding string, band int, bin int, n long").groupBy("encoding", "band", "bin").agg(F.sum("n").alias("n")).where("n > 0")
    return [tuple(r) for r in rows.collect()]


def thresholds(counts: list[tuple[str, int, int, int]], alpha: float = 0.05) -> dict[tuple[str, int], float]:
    """For each (encoding, band) the least p-value bin whose share of false discoveries is at most alpha.

    Every estimate counts one false discovery more than the histogram shows, so a cell of fewer than
    1 / alpha candidates over a threshold can't pass on its own; neighbouring bands of an encoding are
    judged together, from the longest down, until they hold twice as many candidates."""
    cells: dict[str, dict[int, np.ndarray]] = {}
    for name, band, k, n in counts:
        cells.setdefault(name, {}).setdefault(band, np.zeros(BINS))[k] += n
    out = {}
    for name, by_band in cells.items():
        pools: list[tuple[list[int], np.ndarray]] = []
        for band in sorted(by_band, reverse=True):
            if pools and pools[-1][1].sum() < 2 / alpha:
                pools[-1][0].append(band)
                pools[-1][1][:] += by_band[band]
            else:
                pools.append(([band], by_band[band].copy()))
        for bands, cell in pools:
            flat = cell[BINS // 2 :].sum() / (BINS - BINS // 2)  # random strings in each bin
            above = np.cumsum(cell[::-1])[::-1]
            false = 1 + np.maximum(0, above - flat * np.arange(BINS, 0, -1))
            good = [k for k in range(BINS // 2 + 1) if false[k] <= alpha * above[k]]
            # Never below one bin: what the battery rejects at 1 / 64 isn't random.
            out |= {(name, band): max(1, min(good)) / BINS if good else 2.0 for band in bands}
    return out


def find(text: str, limits: dict[tuple[str, int], float]) -> list[tuple[int, int, int]]:
    """All spans by start, then kind; kind 3 (random) marks those the battery adds beside the base ones."""
    base = base_spans(text)
    passed = [(a, b) for a, b, name, band, p in candidates(text) if p >= limits.get((name, band), 2.0)]
    added, at, reach = [], 0, 0  # candidates never overlap each other: one sweep over both lists
    for a, b in passed:
        while at < len(base) and base[at][0] < b:
            reach = max(reach, base[at][2])
            at += 1
        if reach <= a:
            added.append((a, 3, b))
    return sorted(base + added) if added else base


def scan(docs: DataFrame, alpha: float = 0.05, **columns: str) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans, n_random: two narrow passes over the
    texts with one bounded aggregation between them."""
    limits = thresholds(histogram(docs, **columns), alpha)
    names = (*KINDS, "random")

    def rows(texts: list) -> dict[str, list]:
        out: dict[str, list] = {k: [] for k in ("n_assign", "n_access", "n_hex", "base_sha256", "spans", "n_random")}
        for text in texts:
            found = find(text or "", limits)
            for k, kind in enumerate(names):
                out[f"n_{kind}"].append(sum(x[1] == k for x in found))
            out["base_sha256"].append(hashlib.sha256(",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in found if k < 3).encode()).hexdigest())
            out["spans"].append(",".join(f"{names[k]}:{a}:{b}" for a, k, b in found))
        return out

    return map_documents(docs, rows, "n_assign long, n_access long, n_hex long, base_sha256 string, spans string, n_random long", **columns)


def redact(docs: DataFrame, alpha: float = 0.05, mark: str = "[secret]") -> DataFrame:
    """All documents, every span found replaced by ``mark``; touching spans become one mark."""
    limits = thresholds(histogram(docs), alpha)

    def clean(texts: list) -> list:
        out = []
        for text in texts:
            found = find(text, limits) if text else []
            parts, at = [], 0
            for a, _, b in found:
                if a >= at:
                    parts += [text[at:a], mark]
                at = max(at, b)
            out.append("".join([*parts, text[at:]]) if found else text)
        return out

    return rewrite_documents(docs, clean)
