"""Classifiers on held-out rows, odd inputs, and the pipeline against its stages' own rules."""

import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from keysplit.llm import ngram_join, quality, toxicity

D = "/root/testdata/sf0.01"
ODD = [(90_001, None), (90_002, ""), (90_003, "x"), (90_003, "x"), (None, "a b"), (90_004, "long word " * 30_000)]


@pytest.mark.parametrize(("module", "label", "folds", "held", "least"), [(toxicity, "toxic", 5, 0, 0.9), (quality, "quality", 4, 2, 0.9)])
def test_held_out_rows(spark, module, label, folds, held, least):
    docs, labels = spark.read.parquet(f"{D}/documents.parquet"), spark.read.parquet(f"{D}/labels.parquet")
    got = {r.doc_id: r for r in module.op_rows(docs, labels).collect()}
    assert len(got) == docs.count()
    for i, r in got.items():
        assert r.held_out == (zlib.crc32(str(i).encode()) % folds == held)
        assert 0 <= r.score <= 1 and r.predicted == int(r.score >= (0.5 if label == "toxic" else 0.7))
    tests = [(got[r.doc_id].predicted, r[label]) for r in labels.collect() if got[r.doc_id].held_out]
    assert sum(p == y for p, y in tests) / len(tests) > least


@pytest.mark.parametrize("module", [toxicity, quality])
def test_odd_inputs(spark, module):
    model = module.train([("good clean text here", 1), ("bad ugly text", 0)] * 20)
    docs = spark.createDataFrame(ODD, "doc_id long, text string").withColumn("score", F.lit("clash"))
    got = module.score(docs, model).collect()
    assert len(got) == len(ODD)
    by = {}
    for r in got:
        by.setdefault(r.doc_id, set()).add(r.score)
    assert by[90_001] == by[90_002] and all(len(s) == 1 for s in by.values())
    assert module.score(docs.limit(0), model).collect() == []
    one = module.train([("only", 1), ("kind", 1)])
    assert 0.5 < module.scores(pa.array(["x", None]), one)[0] < 1


def test_features_are_counted_by_whole_keys(monkeypatch):
    sample = [(f"{w} text number {i} with an ending", y) for i in range(60) for w, y in (("clean polite", 0), ("toxic rude", 1))]
    whole = toxicity.train(sample)
    monkeypatch.setattr(toxicity, "COUNT_BITS", 4)  # nearly every key shares its slot
    monkeypatch.setattr(toxicity, "SLOT_BITS", 4)
    crowded = toxicity.train(sample)
    assert whole.keys.tolist() == crowded.keys.tolist() and whole.weights.tolist() == crowded.weights.tolist()
    texts = pa.array([t for t, _ in sample] + ["other words, of which none is a feature, " * 3000])
    assert toxicity.scores(texts, crowded).tolist() == toxicity.scores(texts, toxicity.ToxicityModel(crowded.keys, toxicity._sieve(crowded.keys), crowded.weights, crowded.intercept)).tolist()


def test_passages_in_very_long_texts(spark):
    """Of a text without kept n-grams, no length changes the score; 0.1 to 1 MB of foreign text leave both decisions as they were."""
    docs, labels = spark.read.parquet(f"{D}/documents.parquet"), spark.read.parquet(f"{D}/labels.parquet")
    model = toxicity.fit(docs, labels)
    texts = [r.text for r in docs.join(labels, "doc_id").where("text is not null and length(text) < 20000").orderBy("doc_id").limit(60).collect()]
    short = toxicity.scores(pa.array(texts), model)
    rng = np.random.default_rng(7)
    for size in (100_000, 300_000, 1_000_000):
        filler = "".join(map(chr, rng.integers(0x4E00, 0x9FFF, size // 3)))  # three bytes each, in no training text
        long = toxicity.scores(pa.array([f"{t}{filler}" for t in texts]), model)
        assert ((short >= 0.5) == (long >= 0.5)).all() and np.abs(short - long).max() < 1e-9
    assert (short >= 0.5).any() and (short < 0.5).any()


def test_chunks_do_not_change_scores(monkeypatch):
    model = quality.train([("good clean text here " * 40, 1), ("BAD!! UGLY!! " * 50, 0)] * 10)
    texts = pa.array(["some text " * 400, "BAD!! " * 900, "short", ""])
    whole = quality.scores(texts, model)
    each = [quality.scores(texts.slice(i, 1), model)[0] for i in range(4)]
    assert whole.tolist() == pytest.approx(each, abs=1e-6)


def test_pipeline_stages(spark):
    import corpus_pipeline as cp

    assert [n for n, _ in cp.STAGES] == ["toxicity", "quality_classifier", "ngram_jaccard_join", "best_fit_packing"]
    docs = spark.read.parquet(f"{D}/documents.parquet").limit(300).union(spark.createDataFrame([(91_001, None, None, None, None), (91_002, "", "en", "s", 0)], "doc_id long, text string, lang string, source string, n_chars long"))
    labels = spark.read.parquet(f"{D}/labels.parquet")
    clean = cp.drop_toxic(spark, docs, D)
    assert clean.columns == docs.columns
    model = toxicity.fit(docs, labels)
    assert {r.doc_id for r in clean.collect()} == {r.doc_id for r in toxicity.score(docs, model).where("predicted = 0").collect()}
    single = cp.drop_near_copies(spark, docs, D)
    assert single.columns == docs.columns
    assert sorted(r.doc_id for r in single.collect()) == sorted(r.doc_id for r in ngram_join.similar(docs).where("kept").collect())
    packed = cp.pack(spark, single, D)
    assert {r.doc_id for r in packed.select("doc_id").distinct().collect()} == {r.doc_id for r in single.select("doc_id").collect()}
