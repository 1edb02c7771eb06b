"""Similarity joins against brute force on small inputs."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from keysplit.llm import embed_dedup, ngram_join
from keysplit.llm import links as lk


def grams(text, n=5):
    words = "".join(c.lower() if c.isascii() else c for c in text or "").split()
    return {tuple(words)} if 0 < len(words) < n else {tuple(words[i : i + n]) for i in range(len(words) - n + 1)}


def reach(ids, linked):
    root = {i: i for i in ids}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for a, b in linked:
        a, b = sorted((find(a), find(b)))
        root[b] = a
    return {i: find(i) for i in ids}


def brute_texts(rows):
    sets = {i: grams(t) for i, t in rows}
    ids = sorted(sets)
    linked = [(a, b) for k, a in enumerate(ids) for b in ids[k + 1 :] if sets[a] and sets[b] and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]) - 1e-9]
    links = {i: 0 for i in ids}
    for a, b in linked:
        links[a] += 1
        links[b] += 1
    root = reach(ids, linked)
    return {(i, root[i], links[i], root[i] == i) for i in ids}


def test_documents_match_brute_force(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    rng = np.random.default_rng(3)
    base = [f"w{k}" for k in rng.integers(0, 500, 120)]
    near = [(10_000 + i, " ".join(w if rng.random() > 0.01 else f"x{rng.integers(0, 9999)}" for w in base)) for i in range(60)]
    edge = [(20_000, None), (20_001, ""), (20_002, "one two"), (20_003, "ONE  two"), (20_004, "one two three four five"), (20_005, " \n\t "), (20_006, "word " * 40_000)]
    docs = docs.select("doc_id", "text").union(spark.createDataFrame(near + edge, "doc_id long, text string")).withColumn("class_id", F.lit("clash"))
    got = {tuple(r) for r in ngram_join.similar(docs).select("doc_id", "class_id", "n_links", "kept").collect()}
    assert got == brute_texts([(r[0], r[1]) for r in docs.select("doc_id", "text").collect()])


def test_large_group_is_cut_into_blocks(spark, monkeypatch):
    monkeypatch.setattr(ngram_join, "BLOCK_ROWS", 16)
    rng = np.random.default_rng(5)
    base = [f"w{k}" for k in range(200)]
    rows = [(i, " ".join(w if rng.random() > 0.004 else f"x{i}" for w in base)) for i in range(150)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {tuple(r) for r in ngram_join.similar(docs).select("doc_id", "class_id", "n_links", "kept").collect()}
    assert got == brute_texts(rows)


def test_empty_and_null_keys(spark):
    empty = spark.createDataFrame([], "doc_id long, text string")
    assert ngram_join.similar(empty).collect() == []
    some = spark.createDataFrame([(None, "a b c d e f"), (1, "a b c d e f"), (2, "A b c d e f"), (2, "A b c d e f")], "doc_id long, text string")
    kept = ngram_join.keep_one(some).collect()
    assert sorted((r.doc_id or 0, r.text) for r in kept) == [(0, "a b c d e f"), (1, "a b c d e f")]


def test_bands_reach_the_recall():
    bands, rows = ngram_join.choose_bands(0.8, 0.9999, 128)
    assert bands * rows <= 128 and 1 - (1 - 0.8**rows) ** bands >= 0.9999
    with pytest.raises(ValueError):
        ngram_join.choose_bands(0.1, 0.9999999, 2)


def unit(v):
    if v is None or None in v or not len(v) or not np.isfinite(v).all() or not np.any(v):
        return None
    v = np.array(v, np.float64) / np.abs(v).max()
    return v / np.linalg.norm(v)


def brute_vectors(rows):
    """(vec_id, n_links, component_id, kept) of each row, sorted; rows are vectors of their own."""
    x = [unit(v) if label is not None and i is not None else None for i, v, label in rows]
    linked = [
        (a, b)
        for a in range(len(rows))
        for b in range(a + 1, len(rows))
        if x[a] is not None and x[b] is not None and rows[a][2] == rows[b][2] and len(x[a]) == len(x[b]) and x[a] @ x[b] >= 0.93
    ]
    links = [0] * len(rows)
    for a, b in linked:
        links[a] += 1
        links[b] += 1
    root = reach(range(len(rows)), linked)
    least = {}
    for k, (i, _, _) in enumerate(rows):
        least[root[k]] = i if root[k] not in least or least[root[k]] is None else min(least[root[k]], i)
    return sorted(((i, links[k], least[root[k]], i is None or least[root[k]] == i) for k, (i, _, _) in enumerate(rows)), key=str)


def test_vectors_match_brute_force(spark):
    given = spark.read.parquet("/root/testdata/sf0.001/embeddings.parquet").selectExpr("vec_id", "cast(embedding as array<double>) as embedding", "cast(label as long) as label")
    rng = np.random.default_rng(1)
    base = rng.normal(size=64)
    near = [(5_000 + i, [float(np.float32(x)) for x in base + rng.normal(size=64) * 0.1], 3) for i in range(50)]
    one = [1.0] + [0.0] * 63
    edge = [(9_000, None, 1), (9_001, [0.0] * 64, 1), (9_002, [None] + [1.0] * 63, 1), (9_003, [float("nan")] * 64, 1), (9_004, one, None), (9_005, one, 4), (9_006, one, 4), (9_007, one, 5), (9_008, [2.0] + [0.0] * 63, 4)]
    edge += [(9_010, [1e-200] * 64, 6), (9_011, [1e200] * 64, 6), (9_012, [3.0] * 64, 6 + (1 << 48)), (9_013, [1.0] * 32, 6), (9_014, [2.0] * 32, 6), (9_015, [], 6), (9_016, [float("inf")] + [1.0] * 63, 6)]
    edge += [(9_020, one, 7), (9_020, [0.0, 1.0] + [0.0] * 62, 7), (9_021, [0.0, 2.0] + [0.0] * 62, 7), (9_005, one, 4), (None, one, 4)]
    both = given.union(spark.createDataFrame(near + edge, given.schema)).withColumn("item", F.lit("clash"))
    got = sorted((tuple(r) for r in embed_dedup.similar(both).select("vec_id", "n_links", "component_id", "kept").collect()), key=str)
    assert got == brute_vectors([tuple(r)[:3] for r in both.select("vec_id", "embedding", "label").collect()])


@pytest.mark.parametrize("mean_cosine", [0, 0.3, 0.5, 0.7, 0.8, 0.9])
def test_recall_with_a_common_direction(mean_cosine):
    """Pairs that come from outside the sample, at the threshold and above, in cones of vectors."""
    rng = np.random.default_rng(5)
    middle = embed_dedup.units(rng.normal(size=(1, 64)))
    cone = lambda n: embed_dedup.units(mean_cosine**0.5 * middle + (1 - mean_cosine) ** 0.5 * embed_dedup.units(rng.normal(size=(n, 64))))
    coder = embed_dedup.learn(cone(1500), 0.93)
    a = cone(1500)
    for noise in (0.2, 0.3, 0.385):
        b = embed_dedup.units(a + noise * embed_dedup.units(rng.normal(size=a.shape)))
        near = (a * b).sum(axis=1) >= 0.93
        assert near.sum() > 300 and coder.meet(a[near], b[near]) >= 0.95


def test_no_grip_means_that_all_meet():
    rng = np.random.default_rng(2)
    coder = embed_dedup.learn(embed_dedup.units(rng.normal(size=(300, 16))), -0.2)
    assert coder.width == 0 and coder.meet(rng.normal(size=(50, 16)), rng.normal(size=(50, 16))) == 1


def test_two_vectors_and_none(spark):
    schema = "vec_id long, embedding array<double>, label long"
    two = spark.createDataFrame([(1, [1.0] + [0.0] * 7, 0), (2, [1.0, 0.01] + [0.0] * 6, 0)], schema)
    assert sorted(tuple(r) for r in embed_dedup.similar(two).collect()) == [(1, 1, 1, True), (2, 1, 1, False)]
    none = spark.createDataFrame([(1, None, 1)], schema)
    assert [tuple(r) for r in embed_dedup.similar(none).collect()] == [(1, 0, 1, True)]
    assert embed_dedup.similar(spark.createDataFrame([], schema)).collect() == []


@pytest.mark.parametrize("star", [0, 400])
def test_components_in_queries_of_few_joins(spark, monkeypatch, star):
    """The driver holds the plan of every query, so no round repeats its steps within one."""
    joins, write = [], lk.cut
    monkeypatch.setattr(lk, "cut", lambda df: joins.append(df._jdf.queryExecution().optimizedPlan().toString().count("Join ")) or write(df))
    rng = np.random.default_rng(8)
    names = rng.permutation(900).tolist()
    pairs = [(names[i], names[i + 1]) for i in range(300) if i % 60] + [(int(a), int(b)) for a, b in rng.integers(600, 900, (90, 2))]
    pairs += [(2000, 1000 + i) if i % 2 else (1000 + i, 2000) for i in range(star)]
    pairs += pairs[:20] + [(5, 5)]
    got = {r.item: r.component for r in lk.components(spark.createDataFrame(pairs, "item long, root long")).collect()}
    ends = {x for p in pairs if p[0] != p[1] for x in p}
    want = reach(ends, [p for p in pairs if p[0] != p[1]])
    assert got == {i: c for i, c in want.items() if i != c}
    assert 0 < max(joins) <= 4
