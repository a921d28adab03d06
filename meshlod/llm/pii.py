"""Personal data by candidate gradient boosting, in DataFrame functions alone.

High-recall generators (regular expressions of the JVM) propose spans, which may overlap: e-mail
addresses, also spelled with "at" and "dot"; dotted quads; digit strings; telephone numbers with and
without a plus sign. Where a match begins follows from the lengths of what lies between the matches,
so positions are code points. What the base formats' own checks (octets up to 255, Luhn, digit counts)
accept is a base span and stays.

The trees see a candidate's form only: generator, way of writing, result of its format's check, digits,
marks, the characters beside it. Whether it is right is told by evidence that they don't see: a cue in
the words before it, or a base span elsewhere in the document, and that only where the format's check
agrees. Not every right span has such evidence, so shares are measured against those of the base spans
of the same kind. All candidates of the corpus, but those that overlap a base span, are counted by
their features in one aggregation, whose number of rows is bounded by the number of combinations.
Boosted trees of depth two are fitted to these counts; for each kind the least score at which candidates
of documents held back from the trees (three folds by a hash of the id) have evidence ``precision`` times
as often as base spans is its threshold. Candidates over it are added to the base spans of their kind.
The trees return to Spark as nested CASE expressions.

A null text counts as empty. Null ids and repeated rows are scanned like others; an empty table gives an
empty one. Equal scores pass or fail together. Time and memory grow in proportion to a text's length and
its candidates, but for their sort.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import id_text

# Kinds in the order in which they are listed. The patterns match what the plain ones
# match; possessive loops and look-behinds only keep long runs from being tried again and again.
KINDS = ("email", "ip", "card", "phone")
LOCAL = "[A-Za-z0-9._%+-]"
PATTERNS = {
    "email": rf"(?:(?<!{LOCAL})|\G){LOCAL}++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
# What every match of the kind holds: a plain search for it spares most texts the pattern.
HINTS = {"email": "@", "phone": "+"}
SPELLED = rf"(?<!{LOCAL}){LOCAL}++\x20?(?:\[at\]|\(at\)|\x20at\x20)\x20?[A-Za-z0-9-]++\x20?(?:\[dot\]|\(dot\)|\x20dot\x20)\x20?[A-Za-z]{{2,}}"
LOCAL_PHONE = r"(?<![0-9A-Za-z+(.-])\(?[0-9]{3}\)?[\x20.-][0-9]{3}[\x20.-][0-9]{4}(?![0-9])"
CUES = r"(?i)\b(e-?mail|mail|write|reach|phone|tele?|telephone|call|dial|ring|fax|mobile|contact|card|visa|credit|account|ip|host|server|address)"
FEATURES = ("generator", "form", "valid", "digits", "marks", "before", "after")
FOLDS = 3
BLOCK = 4096  # code points of a text that are cut together
TLDS = "com|org|net|edu|gov|mil|int|info|biz|name|dev|app|io|co|eu|us|uk|ca|au|nz|ie|de|at|ch|fr|es|mx|it|nl|be|pl|pt|br|se|no|dk|fi|cz|ru|jp|cn|in"
CHUNK = 256


def _running(values: Column, op) -> Column:
    """Running sums, or another associative ``op``, of an array of whole numbers, by chunks: each chunk is
    run through on its own and joined once."""
    n = F.size(values)
    nothing = F.array().cast("array<long>")
    chunks = F.transform(F.sequence(F.lit(0), F.floor((n - 1) / CHUNK).cast("int")), lambda c: F.slice(values, c * CHUNK + 1, F.lit(CHUNK)))

    def step(acc: Column, x: Column) -> Column:
        return F.struct(op(acc["at"], x).alias("at"), F.concat(acc["out"], F.array(op(acc["at"], x))).alias("out"))

    def inner(chunk: Column, at: Column) -> Column:
        return F.aggregate(chunk, F.struct(at.alias("at"), nothing.alias("out")), step)

    start = F.struct(F.lit(0).cast("long").alias("at"), nothing.alias("out"))
    joined = F.aggregate(chunks, start, lambda acc, chunk: _append(acc, inner(chunk, acc["at"])))
    return F.when(n > 0, joined["out"]).otherwise(nothing)


def _append(acc: Column, got: Column) -> Column:
    return F.aggregate(F.array(got), acc, lambda a, g: F.struct(g["at"].alias("at"), F.concat(a["out"], g["out"]).alias("out")))


def _once(df: DataFrame, name: str, *columns: Column) -> DataFrame:
    """Add a struct that is computed once a row: a generator of one row bars the optimizer from
    copying the expressions into each place, and each loop, that refers to them."""
    return df.select("*", F.explode(F.array(F.struct(*columns))).alias(name))


GENERATORS = (("email", 0, PATTERNS["email"]), ("ip", 0, PATTERNS["ip"]), ("card", 0, PATTERNS["card"]), ("phone", 0, PATTERNS["phone"]), ("email", 1, SPELLED), ("phone", 1, LOCAL_PHONE))


def _digits(m: Column) -> Column:
    return F.regexp_replace(m, "[^0-9]", "")


def _octets_ok(m: Column) -> Column:
    bare = F.transform(F.split(m, r"\."), lambda o: F.regexp_replace(o, "^0+", ""))
    return F.forall(bare, lambda o: (F.length(o) <= 3) & (F.lpad(o, 3, "0") <= "255"))


def _luhn(digits: Column) -> Column:
    figures = F.filter(F.split(F.reverse(digits), ""), lambda x: x != "")
    values = F.transform(figures, lambda x, i: F.when(i % 2 == 0, x).otherwise(F.translate(x, "0123456789", "0246813579")).cast("int"))
    return F.aggregate(values, F.lit(0), lambda a, x: a + x) % 10 == 0


def _valid(kind: str, m: Column) -> Column:
    if kind == "email":
        return F.lit(True)
    if kind == "ip":
        return _octets_ok(m)
    d = _digits(m)
    if kind == "card":
        return F.when(F.length(d).between(16, 19), _luhn(d)).otherwise(F.lit(False))
    return F.length(d).between(8, 15)


def _form(kind: str, m: Column) -> Column:
    """How an extra candidate is written. Spelled e-mails: 2 in brackets, 1 with a known last part; local
    phones: 2 with an area code in brackets, 1 with twice the same dash or dot; else 0."""
    if kind == "email":
        return F.when(m.rlike(r"[\[(]at[\])].*[\[(]dot[\])]"), 2).when(m.rlike(rf"(?i)(dot\x20|dot[\])]\x20?)({TLDS})$"), 1).otherwise(0)
    return F.when(m.rlike(r"^\([0-9]{3}\)"), 2).when(m.rlike(r"^[0-9]{3}([.-])[0-9]{3}\1[0-9]{4}$"), 1).otherwise(0)


def _plausible(kind: str, m: Column) -> Column:
    """The format's check of extra candidates. A spelled e-mail must be an address once its words are signs,
    and be in brackets or of a known last part; a phone has ten digits, no 0 or 1 in front."""
    if kind == "email":
        address = F.regexp_replace(F.regexp_replace(m, r"\x20?(\[at\]|\(at\)|\x20at\x20|(?<=\x20)at\x20)\x20?", "@"), r"\x20?(\[dot\]|\(dot\)|\x20dot\x20|(?<=\x20)dot\x20)\x20?", ".")
        return (_form(kind, m) > 0) & address.rlike(r"^[A-Za-z0-9][A-Za-z0-9._%+-]*@[A-Za-z0-9-]+\.[A-Za-z]{2,}$")
    return (F.length(_digits(m)) == 10) & m.rlike(r"^\(?[2-9]")


def _side(c: Column) -> Column:
    """Class of the character beside a candidate: none, blank, letter, digit, other."""
    return F.when(c == "", 0).when(c.rlike(r"^\s$"), 1).when(c.rlike("^[A-Za-z]$"), 2).when(c.rlike("^[0-9]$"), 3).otherwise(4)


def candidates(docs: DataFrame, **columns: str) -> DataFrame:
    """doc_id, text and ``found``: an array of (kind, s, e, base, features..., cue, free) of all generators, by
    kind, then place; ``free`` ones overlap no base span of their kind."""
    df = id_text(docs, **columns).withColumn("text", F.coalesce("text", F.lit("")))
    none = F.array().cast("array<string>")

    def matches(kind: str, extra: int, pattern: str) -> Column:
        every = F.regexp_extract_all("text", F.lit(pattern), F.lit(0))
        if not extra:
            has = F.contains(F.col("text"), F.lit(HINTS[kind])) if kind in HINTS else F.col("numbers.some")
        else:
            has = F.col("numbers.some") if kind == "phone" else F.contains(F.col("text"), F.lit("dot"))
        return F.when(has, every).otherwise(none)

    df = _once(df, "numbers", F.col("text").rlike("[0-9][0-9. -]?[0-9]|[0-9]\\)").alias("some"))
    df = _once(df, "hit", *(matches(*g).alias(f"m{k}") for k, g in enumerate(GENERATORS)))
    df = _once(df, "gap", *(F.when(F.size(f"hit.m{k}") > 0, F.split("text", g[2], -1)).otherwise(none).alias(f"p{k}") for k, g in enumerate(GENERATORS)))
    df = _once(df, "step", *(F.zip_with(f"hit.m{k}", F.slice(f"gap.p{k}", F.lit(1), F.size(f"hit.m{k}")), lambda m, p: F.length(m) + F.length(p)).alias(f"a{k}") for k in range(len(GENERATORS))))
    df = _once(df, "end", *(F.when(F.size(f"step.a{k}") > 0, F.transform(_running(F.transform(f"step.a{k}", lambda x: x.cast("long")), lambda a, x: a + x), lambda x: x.cast("int"))).otherwise(F.array().cast("array<int>")).alias(f"e{k}") for k in range(len(GENERATORS))))

    def of(k: int, kind: str, extra: int) -> Column:
        n = F.size(f"hit.m{k}")
        zipped = F.arrays_zip(F.col(f"hit.m{k}").alias("m"), F.slice(f"gap.p{k}", F.lit(1), n).alias("p"), F.slice(f"gap.p{k}", F.lit(2), n).alias("q"), F.col(f"end.e{k}").alias("e"))
        # A digit string of a few figures isn't proposed: it is neither a card nor near one.
        rows = F.filter(zipped, lambda x: F.length(x["m"]) >= 12) if kind == "card" else zipped

        def entry(x: Column) -> Column:
            m, before = x["m"], F.right(x["p"], F.lit(24))
            valid = _plausible(kind, m) if extra else _valid(kind, m)
            return F.struct(
                F.lit(KINDS.index(kind)).alias("kind"), (x["e"] - F.length(m)).alias("s"), x["e"].alias("e"), (F.lit(False) if extra else valid).alias("base"),
                F.lit(extra).alias("generator"), (_form(kind, m) if extra else F.lit(0)).alias("form"), valid.cast("int").alias("valid"), F.least(F.lit(20), F.length(_digits(m))).alias("digits"), F.least(F.lit(5), F.length(F.regexp_replace(m, r"[A-Za-z0-9]", ""))).alias("marks"),
                _side(F.right(x["p"], F.lit(1))).alias("before"), _side(F.left(x["q"], F.lit(1))).alias("after"), before.rlike(CUES).alias("cue"),
            )

        return F.transform(rows, entry)

    df = _once(df, "all", F.array_sort(F.concat(*(of(k, kind, extra) for k, (kind, extra, _) in enumerate(GENERATORS)))).alias("found"))
    # The furthest end of base spans up to each candidate, and the next beginning of one behind it, kinds apart.
    wide = F.lit(1 << 33).cast("long")
    some = F.exists("all.found", lambda c: c["base"]) & F.exists("all.found", lambda c: ~c["base"])
    ends = F.transform("all.found", lambda c: F.when(c["base"], (c["kind"] + 1) * wide + c["e"]).otherwise(F.lit(0).cast("long")))
    begins = F.transform(F.reverse("all.found"), lambda c: F.when(c["base"], (F.lit(9) - c["kind"]) * wide - c["s"]).otherwise(F.lit(0).cast("long")))
    none = F.array().cast("array<long>")
    df = _once(df, "near", F.when(some, _running(ends, F.greatest)).otherwise(none).alias("reach"), F.when(some, F.reverse(_running(begins, F.greatest))).otherwise(none).alias("next"))

    def free(c: Column, i: Column) -> Column:
        behind = F.get("near.reach", i) <= (c["kind"] + 1) * wide + c["s"]
        ahead = F.get("near.next", i) <= (F.lit(9) - c["kind"]) * wide - c["e"]
        return c["base"] | F.coalesce(behind & ahead, F.lit(True))

    df = _once(df, "done", F.transform("all.found", lambda c, i: c.withField("free", free(c, i))).alias("found"))
    return df.select("doc_id", "text", F.col("done.found").alias("found"))


@dataclass
class Tree:
    """Depth two: the first test, then one for each side; four leaf values. A test is (feature, most)."""

    root: tuple[int, int]
    left: tuple[int, int]
    right: tuple[int, int]
    leaves: tuple[float, float, float, float]

    def value(self, x: tuple) -> float:
        side = x[self.root[0]] > self.root[1]
        test = self.right if side else self.left
        return self.leaves[2 * side + (x[test[0]] > test[1])]

    def column(self, f: dict[int, Column]) -> Column:
        def leaf(test, k):
            return F.when(f[test[0]] > test[1], F.lit(self.leaves[k + 1])).otherwise(F.lit(self.leaves[k]))

        return F.when(f[self.root[0]] > self.root[1], leaf(self.right, 2)).otherwise(leaf(self.left, 0))


@dataclass
class Model:
    start: float
    trees: list[Tree]
    thresholds: dict[int, float]

    def raw(self, x: tuple) -> float:
        return self.start + sum(t.value(x) for t in self.trees)


def _best(cells: list[tuple], grads: list[tuple[float, float]]) -> tuple[int, int]:
    """The test that lowers the loss most (second-order gain); (0, a bound over all) if none does."""
    best, found = 1e-9, (0, 1 << 20)
    g_all, h_all = sum(g for g, _ in grads), sum(h for _, h in grads)
    for f in range(len(cells[0]) if cells else 0):
        sums: dict[int, list[float]] = {}
        for x, (g, h) in zip(cells, grads, strict=True):
            at = sums.setdefault(x[f], [0.0, 0.0])
            at[0] += g
            at[1] += h
        gl = hl = 0.0
        for v in sorted(sums)[:-1]:
            gl, hl = gl + sums[v][0], hl + sums[v][1]
            gain = gl * gl / (hl + 1) + (g_all - gl) ** 2 / (h_all - hl + 1) - g_all * g_all / (h_all + 1)
            if gain > best:
                best, found = gain, (f, v)
    return found


def boost(table: list[tuple[tuple, int, int]], rounds: int = 24, rate: float = 0.4, precision: float = 0.95) -> Model:
    """Newton boosting of depth-two trees on (features, candidates, right candidates); features begin
    with the kind. Deterministic: cells are taken in their order."""
    table = sorted(table)
    cells = [x for x, _, _ in table]
    n, good = sum(t[1] for t in table), sum(t[2] for t in table)
    start = math.log((good + 1) / (n - good + 1))
    raw = [start] * len(cells)
    trees = []
    for _ in range(rounds if cells else 0):
        p = [1 / (1 + math.exp(-r)) for r in raw]
        grads = [(g - m * q, m * q * (1 - q)) for (_, m, g), q in zip(table, p, strict=True)]
        root = _best(cells, grads)
        sides = [[i for i, x in enumerate(cells) if (x[root[0]] > root[1]) == s] for s in (False, True)]
        tests, leaves = [], []
        for side in sides:
            test = _best([cells[i] for i in side], [grads[i] for i in side])
            tests.append(test)
            for over in (False, True):
                own = [grads[i] for i in side if (cells[i][test[0]] > test[1]) == over]
                leaves.append(rate * max(-4.0, min(4.0, sum(g for g, _ in own) / (sum(h for _, h in own) + 1))))
        tree = Tree(root, tests[0], tests[1], tuple(leaves))
        trees.append(tree)
        raw = [r + tree.value(x) for r, x in zip(raw, cells, strict=True)]
    return Model(start, trees, {k: _threshold([(r, m, g) for r, (x, m, g) in zip(raw, table, strict=True) if x[0] == k], precision) for k in range(len(KINDS))})


def _threshold(scored: list[tuple[float, int, int]], precision: float) -> float:
    """Isotonic calibration (pooled neighbours that fall the wrong way): the least score whose
    calibrated share of right candidates, over 20 of them at least, reaches ``precision``."""
    blocks: list[list] = []  # from the highest score: least score, candidates, right ones
    for r, m, g in sorted(scored, reverse=True):
        blocks.append([r, m, g])
        while len(blocks) > 1 and (blocks[-1][2] * blocks[-2][1] >= blocks[-2][2] * blocks[-1][1] or blocks[-1][0] == blocks[-2][0]):
            r, m, g = blocks.pop()
            blocks[-1] = [r, blocks[-1][1] + m, blocks[-1][2] + g]
    out, n = math.inf, 0
    for r, m, g in blocks:
        if g < precision * m:
            break
        n += m
        out = r if n >= 20 else out
    return out


def fit(rows: list[tuple[tuple, int, bool, int, int]], precision: float = 0.95) -> Model:
    """Trees from all of (features, fold, base, candidates, right ones); thresholds from what trees of the
    other folds say of each fold. A kind's share of right ones is measured against that of its base
    spans, or of all base spans where it has fewer than 20."""

    def table(some) -> list[tuple[tuple, int, int]]:
        sums: dict[tuple, list[int]] = {}
        for x, fold, _, m, g in rows:
            if some(fold):
                own = sums.setdefault(x, [0, 0])
                own[0] += m
                own[1] += g
        return [(x, m, g) for x, (m, g) in sums.items()]

    model = boost(table(lambda fold: True), precision=precision)
    scored: dict[int, list] = {k: [] for k in range(len(KINDS))}
    for fold in range(FOLDS):
        other = boost(table(lambda f: f != fold), precision=precision)  # noqa: B023
        for x, m, g in table(lambda f: f == fold):  # noqa: B023
            scored[x[0]].append((other.raw(x), m, g))
    sure = {k: [sum(r[i] for r in rows if r[2] and r[0][0] == k) for i in (3, 4)] for k in range(len(KINDS))}
    every = [sum(v[i] for v in sure.values()) for i in (0, 1)]
    for k in range(len(KINDS)):
        m, g = sure[k] if sure[k][0] >= 20 else every
        share = g / m if m >= 20 else 1.0
        # Where base spans have no evidence either, it tells nothing.
        model.thresholds[k] = _threshold(scored[k], precision * share) if share >= 0.02 else math.inf
    return model


def train(docs: DataFrame, precision: float = 0.95, **columns: str) -> Model:
    """Counts of all candidates of all documents by their features and fold: as many rows as there are
    combinations of small features, whatever the size of the corpus."""
    names = ("kind", *FEATURES)
    df = candidates(docs, **columns)
    # The number of base spans is taken before the candidates become rows, which then carry no arrays.
    df = _once(df, "own", F.pmod(F.xxhash64("doc_id"), F.lit(FOLDS)).cast("int").alias("fold"), F.size(F.filter("found", lambda c: c["base"])).alias("spans"))
    df = df.select("own.fold", "own.spans", F.explode("found").alias("c")).where("c.free")
    told = F.expr("c.valid = 1 AND (c.cue OR spans - CAST(c.base AS INT) > 0)")
    rows = df.select(*(f"c.{n}" for n in names), "fold", "c.base", told.alias("right")).groupBy(*names, "fold", "base").agg(F.count("*").alias("m"), F.count_if("right").alias("good"))
    return fit([(tuple(r[n] for n in names), r.fold, r.base, r.m, r.good) for r in rows.collect()], precision)


def spans(docs: DataFrame, model: Model, **columns: str) -> DataFrame:
    """doc_id, text, base (array of kind, s, e by kind, then start), spans (the same with those added)."""
    df = candidates(docs, **columns)

    def score(c: Column) -> Column:
        f = dict(enumerate(c[n] for n in ("kind", *FEATURES)))
        return sum((t.column(f) for t in model.trees), F.lit(model.start))

    def limit(c: Column) -> Column:
        out = F.lit(math.inf)
        for k, v in model.thresholds.items():
            out = F.when(c["kind"] == k, F.lit(v)).otherwise(out)
        return out

    bare = lambda c: F.struct(c["kind"].alias("kind"), c["s"].alias("s"), c["e"].alias("e"))
    passed = lambda c: ~c["base"] & c["free"] & (score(c) >= limit(c) - 1e-9)
    df = _once(df, "x", F.transform(F.filter("found", lambda c: c["base"]), bare).alias("base"), F.transform(F.filter("found", passed), bare).alias("more"))
    df = _once(df, "y", F.when(F.size("x.more") > 0, F.array_sort(F.concat("x.base", "x.more"))).otherwise(F.col("x.base")).alias("spans"))
    # Two generators may propose the same span.
    once = F.filter("y.spans", lambda c, i: (i == 0) | (c != F.get("y.spans", i - 1)))
    return df.select("doc_id", "text", F.col("x.base").alias("base"), once.alias("spans"))


def _count(found: str, kind: int) -> Column:
    return F.size(F.filter(found, lambda c: c["kind"] == kind)).cast("long")


def _joined(found: str) -> Column:
    names = F.array(*(F.lit(k) for k in KINDS))
    return F.concat_ws(",", F.transform(found, lambda c: F.concat_ws(":", F.element_at(names, c["kind"] + 1), c["s"].cast("string"), c["e"].cast("string"))))


def scan(docs: DataFrame, precision: float = 0.95, **columns: str) -> DataFrame:
    """doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans, n_added: two narrow passes over the
    texts with one small aggregation between them."""
    df = spans(docs, train(docs, precision, **columns), **columns)
    counts = [_count("base", k).alias(f"n_{kind}") for k, kind in enumerate(KINDS)]
    return df.select("doc_id", *counts, F.sha2(_joined("base"), 256).alias("base_sha256"), _joined("spans").alias("spans"), (F.size("spans") - F.size("base")).cast("long").alias("n_added"))


def redact(docs: DataFrame, precision: float = 0.95, **columns: str) -> DataFrame:
    """doc_id, text with every span replaced by its kind in brackets; spans that overlap become one mark,
    that of the first. Texts are cut by blocks, so that no piece is looked for from the text's begin."""
    df = spans(docs, train(docs, precision, **columns), **columns)
    names = F.array(*(F.lit(f"[{k}]") for k in KINDS))
    by_place = F.array_sort(F.transform("spans", lambda c: F.struct(c["s"].alias("s"), c["e"].alias("e"), c["kind"].alias("kind"))))
    df = _once(df, "z", by_place.alias("spans"))
    df = _once(df, "v", _running(F.transform("z.spans", lambda c: c["e"].cast("long")), F.greatest).alias("reach"), F.when(F.size("z.spans") > 0, F.regexp_extract_all("text", F.lit(f"(?s).{{1,{BLOCK}}}"), F.lit(0))).alias("blocks"))
    before = lambda i: F.when(i > 0, F.get("v.reach", i - 1)).otherwise(F.lit(0).cast("long"))
    heads = F.filter(F.transform("z.spans", lambda c, i: F.struct(before(i).alias("a"), c["s"].cast("long").alias("b"), c["kind"].alias("kind"))), lambda c: c["b"] >= c["a"])
    df = _once(df, "h", heads.alias("heads"))

    def piece(a: Column, b: Column) -> Column:
        """The text from a to b: the end of a block, whole blocks and the begin of one."""
        first, last = F.floor(a / BLOCK).cast("int"), F.floor(b / BLOCK).cast("int")
        head = F.get("v.blocks", first)
        inner = F.array_join(F.slice(F.col("v.blocks"), first + 2, F.greatest(F.lit(0), last - first - 1)), "")
        apart = F.concat(F.substring(head, (a - first * BLOCK + 1).cast("int"), F.lit(BLOCK)), inner, F.coalesce(F.left(F.get("v.blocks", last), (b - last * BLOCK).cast("int")), F.lit("")))
        return F.when(a >= b, F.lit("")).when(first == last, F.substring(head, (a - first * BLOCK + 1).cast("int"), (b - a).cast("int"))).otherwise(apart)

    marked = F.transform("h.heads", lambda c: F.concat(piece(c["a"], c["b"]), F.element_at(names, c["kind"] + 1)))
    rest = piece(F.element_at("v.reach", -1), F.length("text").cast("long"))
    return df.select("doc_id", F.when(F.size("z.spans") > 0, F.concat(F.array_join(marked, ""), rest)).otherwise(F.col("text")).alias("text"))
