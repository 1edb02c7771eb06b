import hashlib
import zlib

import pytest
from pyspark.sql import functions as F

from keysplit.llm import sharding


def brute(key, shards):
    return max(range(shards), key=lambda s: (int(hashlib.md5(f"{key}:{s}".encode()).hexdigest()[:12], 16), -s))


def test_documents_follow_the_law(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    docs = docs.union(spark.createDataFrame([(900_001, None), (900_002, ""), (900_001, None), (None, "x")], docs.schema)).withColumn("shard", F.lit("clash"))
    texts = {}
    for r in docs.select("doc_id", "text").collect():
        texts.setdefault(r.doc_id, []).append((r.text or "").encode())
    got = sharding.shard_documents(docs).collect()
    assert len(got) == sum(map(len, texts.values()))
    for r in got:
        key = "null" if r.doc_id is None else r.doc_id
        assert (r.shard, r.grown_shard, r.law) == (brute(key, 8), brute(key, 9), "key")
        assert r.grown_shard in (r.shard, 8)
        assert (r.size, r.text_crc32) in {(len(t) + 1, zlib.crc32(t)) for t in texts[r.doc_id]}
    for s in range(8):
        slots = sorted(r.slot for r in got if r.shard == s)
        assert slots == list(range(len(slots)))


def test_weights_share_out_and_move_little(spark):
    keys = spark.range(20_000)
    counts = dict(keys.groupBy(sharding.rendezvous(F.col("id"), [1.0, 2.0, 1.0]).alias("s")).count().collect())
    assert abs(counts[1] / 20_000 - 0.5) < 0.02
    moved = keys.select(sharding.rendezvous(F.col("id"), [1.0, 2.0]).alias("a"), sharding.rendezvous(F.col("id"), [1.0, 2.0, 1.0]).alias("b")).where("a <> b and b <> 2")
    assert moved.count() == 0
    with pytest.raises(ValueError):
        sharding.rendezvous(F.col("id"), [0.0])


def test_empty(spark):
    assert sharding.shard_documents(spark.createDataFrame([], "doc_id long, text string")).collect() == []
