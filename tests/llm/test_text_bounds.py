"""Hard cases of the text operators: hostile bytes, malformed grammar, hot ids, several blocks, long texts."""

import hashlib
import math
import random
import re
import time
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from meshlod.llm import decontaminate, language_id, licences, lm_scoring, mpeg_audio, ngram_join, packing, pii, secrets, token_shards

SCHEMA = "doc_id long, text string"
LONG = 10_000_000


def frame(spark, rows):
    return spark.createDataFrame(rows, SCHEMA).repartition(3)


# --- media -------------------------------------------------------------------------------------------


@pytest.mark.parametrize("mark", [b"TAG", b"APETAGEX", b"ID3\4\0\0\0\0\1\1", b"\xff\xf2\xd8\xc0", b"\xff\xf2\xe8\xc0", b"Xing", b"LAME"])
def test_media_payload_survives_marks_at_every_offset(mark):
    rng = random.Random(1)
    for at in range(580):
        data = mpeg_audio.payload((b"a" * at + mark + rng.randbytes(640))[: rng.choice((576, 577, 1152))])
        media = mpeg_audio.embed(data)
        stream = mpeg_audio.parse(media)
        assert mpeg_audio.extract(media, stream) == data and stream.skipped == 0 and stream.bad_crc == 0


def test_media_reads_tags_behind_the_chain():
    data = mpeg_audio.payload(b"x" * 700 + b"TAG" * 300)
    media = mpeg_audio.embed(data)
    ape = b"APETAGEX" + (2000).to_bytes(4, "little") + (32 + 5).to_bytes(4, "little") + (1).to_bytes(4, "little")
    ape = ape + b"\0\0\0\xa0" + b"\0" * 8 + b"items" + ape + b"\0\0\0\x80" + b"\0" * 8
    for tail in (b"", ape, b"TAG" + b"song".ljust(125, b"\0"), ape + b"TAG" + b"song".ljust(125, b"\0")):
        stream = mpeg_audio.parse(media + tail)
        assert mpeg_audio.extract(media + tail, stream) == data and stream.skipped == 0
        assert stream.table["frames"] == len(stream.offsets) and stream.tags["TIT2"] == "payload"
    plain = media[10 + int.from_bytes(media[6:10]) :]
    assert mpeg_audio.parse(plain + b"TAG" + b"song".ljust(125, b"\0")).tags["TIT2"] == "song"


def test_media_index(spark):
    data = mpeg_audio.payload(random.Random(3).randbytes(5120))
    media = mpeg_audio.embed(data)
    whole = mpeg_audio.parse(media)
    assert sorted(whole.kbps) == [144, 160]
    for k in (0, 25, 99):  # the table's places lie before the frames they stand for, by less than 1/256 of the bytes
        begin = media.find(b"\xff\xf2")
        size = whole.table["bytes"]
        aim = whole.offsets[k * len(whole.offsets) // 100] - begin
        assert 0 <= aim - whole.toc[k] * size // 256 <= size // 256 + 1
    cut = whole.offsets[3]
    rows = [(1, media), (2, media[:cut] + b"junk\xff\xff" + media[cut:]), (3, b""), (4, None), (None, media)]
    got = mpeg_audio.index_media(spark.createDataFrame(rows, "doc_id long, media binary"))
    by_id = {r.doc_id: r for r in got.collect()}
    assert by_id[1].variable and by_id[1].n_frames == len(whole.offsets) == by_id[2].n_frames and by_id[1].seconds == len(data) / 16000
    assert by_id[2].skipped_bytes == 6 and by_id[3].n_frames == by_id[4].n_frames == 0 and list(by_id[None].offsets) == whole.offsets


# --- tokens ------------------------------------------------------------------------------------------


def test_token_shards_split_hot_ids_and_serve_single_documents(spark, tmp_path):
    _tokenizer_assets = pytest.importorskip("meshlod._tokenizer_assets")
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    library = Tokenizer.from_file(path)
    encode = lambda t: library.encode(t or "", add_special_tokens=False).ids + [2]
    rows = [(None, f"nobody {k}") for k in range(150)] + [(7, "the very same")] * 200 + [(k, f"text {k} it's {'x' * (k % 40)}!?$$$ don't...") for k in range(100, 400)] + [(500, None), (501, "")]
    docs = spark.createDataFrame(rows, SCHEMA).repartition(6)
    manifest = token_shards.write_shards(docs, path, str(tmp_path / "out"), frame_bytes=2048, shard_bytes=1000).cache()
    assert manifest.count() > 4 and max(r.docs for r in manifest.collect()) < 160
    bounds = [(r.first_id, r.last_id) for r in manifest.orderBy("shard").collect() if r.first_id is not None]
    assert all(a <= b for a, b in bounds) and all(x[1] <= y[0] for x, y in zip(bounds, bounds[1:], strict=False))
    every = token_shards.read_shards(spark, manifest).collect()
    assert sorted((r.doc_id or -1, list(r.ids)) for r in every) == sorted((d or -1, encode(t)) for d, t in rows)
    starts = sorted((r.start, r.n_tokens) for r in every)
    assert all(a + n == b for (a, n), (b, _) in zip(starts, starts[1:], strict=False))
    wanted = spark.createDataFrame([(7,), (101,), (399,), (500,), (501,), (9999,), (None,), (101,)], "doc_id long")
    got = sorted((r.doc_id, list(r.ids)) for r in token_shards.read_documents(spark, manifest, wanted).collect())
    assert got == sorted((d, encode(t)) for d, t in rows if d in (7, 101, 399, 500, 501))


def test_encoder_equals_the_library_on_odd_strings():
    _tokenizer_assets = pytest.importorskip("meshlod._tokenizer_assets")
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    library, cache = Tokenizer.from_file(path), token_shards.WordCache(path, 2, limit=500)
    rng = random.Random(4)
    letters = "abc XYZ éüß ñ'sd<|endoftext|>.,!?$%&*-_/\\()[]{}0129\t\r\n ΣσςЖ中🙂\u0301ı İ\x1c\x85\u2028\u3000@#^~`+=:;\"|>< "
    for _ in range(150):
        texts = ["".join(rng.choice(letters) for _ in range(rng.randrange(60))) for _ in range(20)] + ["it's don't " + rng.choice(["a'", "x's.", "y.'s", "z<|", "<|startoftext|>w!", "q!'re"])]
        for text, ids in zip(texts, cache.encode(texts), strict=True):
            assert np.frombuffer(ids, "<u2").tolist() == library.encode(text, add_special_tokens=False).ids


# --- licences ----------------------------------------------------------------------------------------


def test_licence_grammar():
    """All short token sequences: a plain recursive reading and the shunting-yard agree."""
    names = {"mit": True, "gpl": False}

    def parse(tokens):
        """Value and families of a whole well-formed expression; what follows a whole one outside brackets is prose."""
        at = 0

        def peek():
            return tokens[at] if at < len(tokens) else None

        def atom():
            nonlocal at
            t = peek()
            if t == "(":
                at += 1
                got = either()
                if peek() != ")":
                    raise ValueError
                at += 1
                return got
            if t in names:
                at += 1
                if peek() == "with":
                    at += 1
                    if peek() not in names:
                        raise ValueError
                    at += 1
                return names[t], {t}
            raise ValueError

        def both():
            nonlocal at
            got = atom()
            while peek() == "and":
                at += 1
                other = atom()
                got = got[0] and other[0], got[1] | other[1]
            return got

        def either():
            nonlocal at
            got = both()
            while peek() == "or":
                at += 1
                other = both()
                got = got[0] or other[0], got[1] | other[1]
            return got

        try:
            got = either()
        except ValueError:
            return None
        if peek() in (")", "with"):
            return None
        return got[0], sorted(got[1])

    rng = random.Random(2)
    for _ in range(30_000):
        tokens = [rng.choice(["(", ")", "and", "or", "with", "mit", "gpl"]) for _ in range(rng.randrange(1, 9))]
        assert licences.evaluate(" ".join(tokens)) == parse(tokens), tokens
    for line in ("License: gpl with (mit or bsd)", "License: with", "license: (", "SPDX-License-Identifier: )(", "License: mit with"):
        assert licences.scan_text(line)[5] == ""
    assert licences.scan_text("License: mit (see the file)")[5] == "mit"
    assert licences.scan_text("License: gpl-2.0 with classpath-exception-2.0 or mit")[7] is True


# --- secrets -----------------------------------------------------------------------------------------


def test_false_discoveries_are_counted_one_more():
    assert secrets.thresholds([("base62", 32, 40, 1)]) == {("base62", 32): 2.0}
    assert secrets.thresholds([("base62", 32, k, 1) for k in range(32, 50)])["base62", 32] == 2.0
    full = secrets.thresholds([("base62", 32, k, 10) for k in range(64)])
    assert full["base62", 32] <= 0.5
    # Short bands join the longer ones of their encoding; other encodings stay apart.
    mixed = secrets.thresholds([("base62", 40, k, 10) for k in range(64)] + [("base62", 32, 50, 3), ("hex", 32, 50, 3)])
    assert mixed["base62", 40] <= 0.5 and mixed["hex", 32] == 2.0


def test_added_secrets_against_a_plain_version(spark):
    rng = random.Random(7)
    letters = secrets.ENCODINGS["base62"]
    keys = ["".join(rng.choice(letters) for _ in range(44)) for _ in range(400)]
    words = ["".join(rng.choice(["Alpha", "Order", "item", "List", "view2", "Total"]) for _ in range(9))[:44] for _ in range(400)]
    rows = [(k, f"see {a} and {b} here, token={a[:9]}") for k, (a, b) in enumerate(zip(keys, words, strict=True))] + [(None, None), (9999, "")]
    got = {r.doc_id: r for r in secrets.scan(frame(spark, rows)).collect()}
    cells = Counter()
    for _, text in rows:
        for _, _, name, band, p in secrets.candidates(text or ""):
            cells[name, band, min(63, int(p * 64))] += 1
    limits = secrets.thresholds([(*k, n) for k, n in cells.items()])
    right = wrong = 0
    for doc_id, text in rows:
        text = text or ""
        base = [(m.start(), m.end()) for m in re.finditer(r"token=[A-Za-z0-9+/_.=-]{6,}", text)]
        want = [f"random:{a}:{b}" for a, b, name, band, p in secrets.candidates(text) if p >= limits.get((name, band), 2) and not any(a < e and s < b for s, e in base)]
        found = [x for x in got[doc_id].spans.split(",") if x.startswith("random")]
        assert found == want and got[doc_id].n_random == len(want)
        for x in found:
            a, b = map(int, x.split(":")[1:])
            right += text[a:b] in keys
            wrong += text[a:b] not in keys
    assert right >= 0.85 * len(keys) and wrong <= 0.06 * right


# --- packing -----------------------------------------------------------------------------------------


def test_packing_spreads_hot_ids_and_long_documents(spark):
    rows = [(None, None)] * 900 + [(7, "same text")] * 600 + [(8, "y" * 2_000_000)] + [(k, "z" * k) for k in range(100, 200)]
    got = packing.pack_documents(frame(spark, rows), shard_pieces=100).collect()
    shards = Counter(r.shard for r in got)
    assert max(shards.values()) < 200
    total = Counter()
    for r in got:
        total[r.doc_id] += r.length
    assert total[None] == 900 and total[7] == 600 * 10 and total[8] == 2_000_001
    bins = defaultdict(list)
    for r in got:
        bins[r.shard, r.bin].append(r)
    for own in bins.values():
        at = 0
        for r in sorted(own, key=lambda r: (r.offset, r.length)):
            assert r.offset == at
            at += r.length
        assert at <= own[0].capacity


# --- decontamination ---------------------------------------------------------------------------------


def test_long_items_are_cut_into_blocks(spark):
    rng = random.Random(3)
    words = [f"w{rng.randrange(400)}" for _ in range(5000)]
    items = spark.createDataFrame([("a", " ".join(words)), ("a", " ".join(words)), ("b", " ".join(words[100:140])), (None, "x y z"), ("", "p q"), ("c", "a " * 3000)], "item_id string, text string")
    texts = [(1, " ".join(words[300:330])), (2, "x y z p q"), (3, " ".join(words[120:131])), (4, "a " * 40), (5, " ".join(words[k] for k in range(0, 40, 2))), (None, None)]
    for block_words in (64, 1000, 1_000_000):
        got = {r.doc_id: r for r in decontaminate.report(frame(spark, texts), items, block_words=block_words).collect()}
        digest = lambda *x: hashlib.sha256(",".join(x).encode()).hexdigest()
        assert (got[1].n_hit, got[1].n_items, got[1].items_sha256) == (30, 1, digest("a"))
        assert (got[2].n_hit, got[2].n_items, got[2].items_sha256) == (5, 2, digest("", ""))
        assert (got[3].n_hit, got[3].items_sha256) == (11, digest("a", "b"))
        assert (got[4].n_hit, got[4].items_sha256) == (40, digest("c")) and got[5].n_hit == got[None].n_hit == 0


def test_automaton_is_small():
    import pickle

    rng = random.Random(4)
    items = [(str(k), [b"w%d" % min(20_000, int(rng.paretovariate(0.6))) for _ in range(100)]) for k in range(1000)]
    assert len(pickle.dumps(decontaminate.Automaton(items), 5)) < 150 * 100_000


# --- language identification -------------------------------------------------------------------------


def plain_kneser_ney(texts, letters, order):
    """Interpolated Kneser-Ney by dictionaries: probability of a code after its context."""
    streams = []
    for text in texts:
        codes = [0]
        for c in text.lower():
            code = letters.index(c) + 1 if c in letters else -1 if c.isalpha() else 0
            if code or codes[-1]:
                codes.append(code)
        streams.append([0] * (order - 1) + codes)
    counts = {order: Counter(tuple(s[k - order + 1 : k + 1]) for s in streams for k in range(order - 1, len(s)))}
    for n in range(order - 1, 0, -1):
        counts[n] = Counter(g[1:] for g in counts[n + 1])
    size = len(letters) + 2

    def discount(n):
        one, two = (sum(v == k for v in counts[n].values()) for k in (1, 2))
        return min(0.95, max(0.05, one / (one + 2 * two))) if one else 0.5

    def p(gram):
        n = len(gram)
        lower = p(gram[1:]) if n > 1 else 1 / size
        own = {g: v for g, v in counts[n].items() if g[:-1] == gram[:-1]}
        total = sum(own.values())
        if not total:
            return lower
        d = discount(n)
        return max(counts[n][gram] - d, 0) / total + d * len(own) / total * lower

    def loss(text):
        codes = [0]
        for c in text.lower():
            code = letters.index(c) + 1 if c in letters else -1 if c.isalpha() else 0
            if code or codes[-1]:
                codes.append(code)
        s = [0] * (order - 1) + codes
        return -sum(math.log(p(tuple(s[k - order + 1 : k + 1]))) for k in range(order - 1, len(s))) / len(codes)

    return loss


@pytest.mark.parametrize("letters", ["abcd", "abcd" + "".join(chr(0x4E00 + k) for k in range(80))])
def test_kneser_ney_against_a_plain_version(letters):
    rng = random.Random(5)
    word = lambda: "".join(rng.choice("aabbcd" + letters[-2:]) for _ in range(rng.randrange(1, 6)))
    texts = [" ".join(word() for _ in range(12)) + rng.choice(["", ".", "  ", "x"]) for _ in range(6)]
    bits = language_id.bits_of(letters)
    keys, _ = language_id.grams(texts, letters, 3)
    got, n = np.unique(keys, return_counts=True)
    levels = language_id.kneser_ney(got, n[:, None].astype("f8"), 3, bits, len(letters))
    model = language_id.Model(["x"], letters, 3, levels)
    want = plain_kneser_ney(texts, letters, 3)
    asked = texts + ["abba dcba", "dddd", "", "bad cab", "xyz abc"]
    loss = model.losses(asked)[0][:, 0]
    for text, value in zip(asked, loss, strict=True):
        assert abs(value - want(text)) < 1e-4


def test_language_windows_and_letters(spark):
    texts = [None, "", "ab ca bb " * 40, "ΣΑΣ ΟΔΟΣ", "c" * 300]
    keys, _ = language_id.grams(["abcab cab"], "abcσαοδ", 3)
    got, n = np.unique(keys, return_counts=True)
    model = language_id.Model(["x"], "abcσαοδ", 3, language_id.kneser_ney(got, n[:, None].astype("f8"), 3, 6, 7))
    want = model.losses(texts)
    was = language_id.WINDOW, language_id.CUT
    try:
        language_id.WINDOW, language_id.CUT = 7, 3
        again = model.losses(texts)
    finally:
        language_id.WINDOW, language_id.CUT = was
    assert np.allclose(want[0], again[0], atol=1e-5) and want[2].tolist() == again[2].tolist()
    # Languages of scripts whose letters together are more than six bits hold.
    rng = random.Random(6)
    scripts = {"el": range(0x3B1, 0x3C9), "ru": range(0x430, 0x450), "hy": range(0x561, 0x587), "en": range(0x61, 0x7B)}
    rows = [(k, " ".join("".join(chr(rng.choice(scripts[lang])) for _ in range(5)) for _ in range(8)), lang) for k, lang in enumerate(sorted(scripts) * 60)]
    table = spark.createDataFrame(rows + [(9000, "x", None), (None, None, "en"), (1, "ab ab", "en")], "doc_id long, text string, lang string")
    got = {r.doc_id: r for r in language_id.held_out_predictions(table).where("doc_id < 9000 AND held_out").collect()}
    assert got and all(got[k].lang_pred == rows[k][2] for k in got)
    few = language_id.train(language_id.labelled_documents(table), max_languages=2)
    assert few.languages == ["el", "en"]


# --- LM scoring --------------------------------------------------------------------------------------


def test_lm_scoring_leaves_the_document_out(spark, monkeypatch):
    rng = random.Random(8)
    vocabulary = [f"v{int(rng.paretovariate(0.8))}" for _ in range(200)]
    rows = [(k, " ".join(rng.choice(vocabulary) for _ in range(rng.randrange(1, 40)))) for k in range(40)] + [(100, None), (101, "..."), (None, "v1 v2 v1 v2"), (3, "v1 v1 v1")]
    wanted = {1, 3, 5, 7, 11, 100}
    targets = spark.createDataFrame([(k,) for k in wanted], "doc_id long")
    streams = []
    for doc_id, text in rows:
        words = lm_scoring.words_of(text)
        s = [b"", *words, b""] if words else []
        streams.append((doc_id, list(zip(s, s[1:], strict=False))))
    every = Counter(x for _, s in streams for x in s)
    target = Counter(x for d, s in streams if d in wanted for x in s)
    size = len({a for a, _ in every})

    def discount(c):
        one, two = (sum(v == k for v in c.values()) for k in (1, 2))
        return one / (one + 2 * two) if one else 0.5

    def mean(c, d, own, stream):
        rest = Counter({k: v - own[k] for k, v in c.items() if v > own[k]})
        before, kinds = Counter(), Counter()
        for (a, _), v in rest.items():
            before[a] += v
            kinds[a] += 1
        total = sum(rest.values())
        uni = lambda b: (before[b] + 1) / (total + size)
        return -sum(math.log(max(rest[a, b] - d, 0) / before[a] + d * kinds[a] / before[a] * uni(b) if before[a] else uni(b)) for a, b in stream) / len(stream)

    want = []
    for doc_id, s in streams:
        if s:
            own = Counter(s)
            t = mean(target, discount(target), own if doc_id in wanted else Counter(), s)
            b = mean(every, discount(every), own, s)
            want.append((doc_id, len(s) - 1, round(t, 6), round(b, 6)))
        else:
            want.append((doc_id, 0, None, None))
    for chunk in (lm_scoring.CHUNK_TOKENS, 50):
        monkeypatch.setattr(lm_scoring, "CHUNK_TOKENS", chunk)
        got = lm_scoring.cross_entropy_difference(frame(spark, rows), targets, words=None, leave_out=True).collect()
        have = [(r.doc_id, r.n_tokens, None if r.target_loss is None else round(r.target_loss, 6), None if r.background_loss is None else round(r.background_loss, 6)) for r in got]
        assert sorted(have, key=repr) == sorted(want, key=repr)


# --- personal data -----------------------------------------------------------------------------------


def test_pii_positions_and_added_spans_against_a_plain_version(spark):
    """Spelled addresses and local numbers beside cues are found at their places; without a cue anywhere
    near such a form, or where the form fails its check, nothing is added."""
    rng = random.Random(9)
    plain = ["the cat sat", "we look at the dot", "it was row 111 222 3333", "naïve œuvre", "nothing here"]
    rows, want = [], {}
    for k in range(240):
        before = rng.choice(plain) + ". "
        if k % 4 == 0:
            lead, hit, kind = "e-mail ", f"user{k} (at) site{k} (dot) org", "email"
        elif k % 4 == 1:
            lead, hit, kind = "phone ", f"555-{200 + k}-{1000 + k}", "phone"
        elif k % 4 == 2:
            lead, hit, kind = "mail ", f"a{k}@b{k}.org", "email"
        else:
            lead, hit, kind = "", "", ""
        text = before + lead + hit + rng.choice([" now", "", " ok."])
        rows.append((k, text))
        s = len(before + lead)
        want[k] = f"{kind}:{s}:{s + len(hit)}" if hit else ""
    rows += [(1000, None), (None, "tel 555-300-1234 x"), (1001, "")]
    got = {r.doc_id: r for r in pii.scan(frame(spark, rows)).collect()}
    right = sum(got[k].spans == want[k] for k in want)
    assert all(got[k].spans == want[k] for k in want if k % 4 in (2, 3)) and right >= 0.95 * len(want)
    assert got[1000].spans == got[1001].spans == ""
    texts = {r.doc_id: r.text for r in pii.redact(frame(spark, rows)).collect()}
    for k, (_, text) in enumerate(rows[:240]):
        if got[k].spans:
            kind, s, e = got[k].spans.split(":")
            assert texts[k] == text[: int(s)] + f"[{kind}]" + text[int(e) :]


def test_pii_redacts_overlaps_and_long_texts(spark):
    text = "".join(f"é{k} user{k}@host.org, 10.0.0.{k % 256} and " for k in range(3000))
    got = pii.redact(frame(spark, [(1, text), (2, "no"), (3, "x 10.0.0.1@host.org y")])).collect()
    by_id = {r.doc_id: r.text for r in got}
    assert by_id[1] == "".join(f"é{k} [email], [ip] and " for k in range(3000)) and by_id[2] == "no"
    assert by_id[3] == "x [email] y"


def test_pii_time_grows_with_the_candidates(spark):
    def took(n):
        rows = [(1, "".join(f"user{k}@host{k}.org " for k in range(n)))]
        start = time.time()
        got = pii.scan(spark.createDataFrame(rows, SCHEMA)).collect()[0]
        assert got.n_email == n
        return time.time() - start

    took(100)
    small, large = took(10_000), took(80_000)
    assert large < 8 * small + 15


# --- near copies -------------------------------------------------------------------------------------


def test_repeated_ids_keep_their_other_texts(spark):
    base = [f"w{k}" for k in range(60)]
    rows = [(1, " ".join(base)), (2, " ".join(base[:-1] + ["x"])), (2, "quite another text that nothing else is like at all"), (2, "quite another text that nothing else is like at all"), (3, "a third one " * 5), (None, " ".join(base)), (4, None), (4, "")]
    kept = sorted(((r.doc_id, r.text) for r in ngram_join.keep_one(frame(spark, rows), 3, 80).collect()), key=repr)
    assert kept == sorted([rows[0], rows[2], rows[4], rows[5], rows[6], rows[7]], key=repr)


def test_hot_groups_are_split(spark, monkeypatch):
    monkeypatch.setattr(ngram_join, "HOT", 5)
    base = [f"w{k}" for k in range(120)]
    rows = [(k, " ".join(base)) for k in range(40)] + [(100 + k, " ".join(base[:k] + [f"x{k}"] + base[k + 1 :])) for k in range(40)] + [(200 + k, f"other {k} " * 9) for k in range(5)]
    got = {r.doc_id: r for r in ngram_join.link(frame(spark, rows), 3, 90).collect()}
    sets = {d: set(ngram_join.shingles(t).tolist()) for d, t in rows}
    for a, x in sets.items():
        linked = {b for b, y in sets.items() if a != b and 100 * len(x & y) >= 90 * len(x | y)}
        assert got[a].n_links == len(linked)
        assert got[a].component_id == (0 if a < 200 else a)


# --- very long texts ---------------------------------------------------------------------------------


def test_very_long_texts(spark):
    """One text of ten million characters beside small ones goes through every operator."""
    rng = random.Random(10)
    unit = " ".join(f"word{rng.randrange(5000)}" for _ in range(2000)) + " mail me: long@example.org, token=abcdef123456. "
    text = (unit * (LONG // len(unit) + 1))[:LONG]
    docs = spark.createDataFrame([(1, text, "en"), (2, "small one", "de"), (3, None, None)], "doc_id long, text string, lang string")
    data = text.encode()
    media = {r.doc_id: r for r in mpeg_audio.digests(docs).collect()}
    padded = data + b"\xff" * (-len(data) % 576)
    assert media[1].payload_sha256 == hashlib.sha256(padded).hexdigest() and media[1].tail_crc32 == zlib.crc32(padded[-32:])
    assert {r.doc_id: r.n_assign for r in secrets.scan(docs).collect()}[1] == len(re.findall("token=[a-z0-9]{6,}", text))
    assert {r.doc_id: r.n_words for r in licences.scan(docs).collect()}[1] == len(re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", text))
    items = spark.createDataFrame([("i", " ".join(unit.split()[:10]))], "item_id string, text string")
    assert {r.doc_id: r.n_hit for r in decontaminate.report(docs, items).collect()}[1] >= 10 * (LONG // len(unit))
    packed = packing.pack_documents(docs).where("doc_id = 1").collect()
    assert sum(r.length for r in packed) == len(data) + 1
    assert language_id.identify(docs, language_id.train(docs)).count() == 3
    scored = {r.doc_id: r for r in lm_scoring.cross_entropy_difference(docs, docs.where("doc_id = 2").select("doc_id"), words=None, leave_out=True).collect()}
    assert scored[1].n_tokens == len(lm_scoring.words_of(text)) and scored[1].difference is not None
    assert {r.doc_id: r.n_links for r in ngram_join.link(docs).collect()} == {1: 0, 2: 0, 3: 0}


def test_pii_of_a_long_text(spark):
    """Shorter than those above: this operator's regular expressions take minutes for ten million characters."""
    text = ("some words of a long text " * 400 + "mail me: long@example.org. ") * 20
    found = {r.doc_id: r for r in pii.scan(spark.createDataFrame([(1, text), (2, None)], SCHEMA)).collect()}
    assert found[1].n_email == 20 and found[2].n_email == 0
