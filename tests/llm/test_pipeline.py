"""The whole pipeline against plain versions of its stages, stage by stage, over every document."""

from collections import Counter, defaultdict

import pytest

from meshlod.llm import language_id, packing

from .test_text_operators import SF, brute_classes, brute_hits, brute_secrets, split_words


@pytest.fixture(scope="module")
def stages(spark):
    """What each stage left: name, rows by id."""
    corpus_pipeline = pytest.importorskip("corpus_pipeline")
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    out = [("documents", docs.columns, {r.doc_id: r for r in docs.collect()})]
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = corpus_pipeline.materialize(stage(spark, docs, SF), name)
        out.append((name, docs.columns, {r.doc_id: r for r in docs.collect()}))
    return out


def test_order_and_columns(stages):
    assert [n for n, _, _ in stages] == ["documents", "language_id", "ngram_jaccard_join", "decontamination", "secret_scan"]
    assert all(columns == stages[0][1] for _, columns, _ in stages)


def test_language_stage_keeps_what_its_models_tell(spark, stages):
    (_, _, before), (_, _, after) = stages[:2]
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    model = language_id.train(language_id.labelled_documents(docs))
    rejected = {d for d, r in before.items() if model.predict([r.text])["rejected"][0]}
    assert set(after) == set(before) - rejected and all(after[d].text == before[d].text for d in after)
    assert len(rejected) < 0.05 * len(before)


def test_near_copy_stage(stages):
    (_, _, before), (_, _, after) = stages[1:3]
    classes = brute_classes([(d, r.text) for d, r in before.items()], 5, 80)
    assert set(after) == {d for d, _, c in classes if d == c}


def test_benchmark_stage(spark, stages):
    (_, _, before), (_, _, after) = stages[2:4]
    items = [(str(r.item_id), split_words(r.text)) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    gone = set()
    for d, r in before.items():
        words = split_words(r.text)
        hit, _ = brute_hits(words, items)
        if sum(hit) * 2 > len(words):
            gone.add(d)
        else:
            assert split_words(after[d].text) == [w for w, h in zip(words, hit, strict=True) if not h]
            assert any(hit) or after[d].text == r.text
            assert after[d].n_chars == (r.n_chars if after[d].text == r.text else len(after[d].text))
    assert set(after) == set(before) - gone


def test_secret_stage(stages):
    (_, _, before), (_, _, after) = stages[3:5]
    assert set(after) == set(before)
    for d, r in before.items():
        spans = brute_secrets(r.text)
        if not spans:
            assert after[d].text == r.text
            continue
        parts, at = [], 0
        for a, _, b in spans:
            if a >= at:
                parts += [r.text[at:a], "[secret]"]
            at = max(at, b)
        assert after[d].text == "".join([*parts, r.text[at:]])


def test_run_packs_all_that_is_left(spark, stages):
    import corpus_pipeline

    rows = corpus_pipeline.run(spark, SF).collect()
    want = {d: len((r.text or "").encode()) + 1 for d, r in stages[-1][2].items()}
    total: Counter = Counter()
    bins = defaultdict(list)
    for r in rows:
        total[r.doc_id] += r.length
        bins[r.shard, r.bin].append(r)
    assert total == want
    for own in bins.values():
        at = 0
        for r in sorted(own, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= own[0].capacity and own[0].capacity in packing.CAPACITIES
