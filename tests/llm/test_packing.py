import zlib

import numpy as np
from keysplit import _tokenizer_assets
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from keysplit.llm import packing

PATH = _tokenizer_assets.path("word_bpe_49k.json")
LIBRARY = Tokenizer.from_file(PATH)
ENCODER = packing.WordEncoder(PATH)
ODD = ["It's Ünïcode, don't!", "<|endoftext|> x<|startoftext|>y <|ENDOFTEXT|>", "T̈ é İ ΑΣ Σ", "a" * 500, "aaa aaaa b c", "1,234.5 %%% ***", "\x1c x \x85 y", "", "日本語 テキスト", "ﬁ ǅ word.. end|"]


def same(text):
    assert np.frombuffer(ENCODER.encode([text.encode()])[0], "<u4").tolist() == LIBRARY.encode(text, add_special_tokens=False).ids, text


def test_ids_equal_the_library(spark):
    for text in ODD:
        same(text)
    for row in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("text").collect():
        same(row.text)


@given(st.text(max_size=40))
@settings(max_examples=300, deadline=None)
def test_any_text(text):
    same("".join(c for c in text if not 0xD800 <= ord(c) < 0xE000))


def test_sequences_are_whole(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    docs = docs.union(spark.createDataFrame([(70_000, None), (70_001, ""), (70_001, ""), (None, "x y"), (70_002, "word " * 9000)], docs.schema)).withColumn("length", F.lit("clash"))
    got = packing.pack_documents(docs).collect()
    texts = {}
    for r in docs.select("doc_id", "text").collect():
        texts.setdefault(r.doc_id, []).append(LIBRARY.encode(r.text or "", add_special_tokens=False).ids + [0])
    by_doc = {}
    for r in got:
        by_doc.setdefault(r.doc_id, []).append(r)
    assert by_doc.keys() == texts.keys()
    for doc, ids in texts.items():
        if len(ids) == 1:
            want = [(k, a, len(ids[0][a : a + 2048]), zlib.crc32(np.array(ids[0][a : a + 2048], "<u4").tobytes())) for k, a in enumerate(range(0, len(ids[0]), 2048))]
            assert sorted((r.piece, r.start, r.length, r.ids_crc32) for r in by_doc[doc]) == want
    places = {}
    for r in got:
        places.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for held in places.values():
        end = 0
        for offset, length in sorted(held):
            assert offset == end
            end += length
        assert end <= 2048
    assert len(places) <= -(-sum(r.length for r in got) // 2048) * 1.02 + 1


def test_placement_lowers_the_sum_of_squares():
    rng = np.random.default_rng(0)
    sizes = np.sort(rng.integers(1, 21, 200))[::-1]
    sequence, offset = packing.place(sizes, 20)
    gaps = {}
    for size, s, at in zip(sizes.tolist(), sequence.tolist(), offset.tolist()):
        count = {}
        for g in gaps.values():
            count[g] = count.get(g, 0) + 1
        fits = [g for g in count if g >= size]

        def total(g):
            after = dict(count)
            after[g] -= 1
            after[g - size] = after.get(g - size, 0) + 1
            return sum(v * v for k, v in after.items() if k)

        if fits:
            assert s in gaps and total(gaps[s]) == min(map(total, fits))
        else:
            assert s not in gaps
        gaps[s] = gaps.get(s, 20) - size
        assert gaps[s] >= 0 and at + size + gaps[s] == 20


def test_empty(spark):
    assert packing.pack_documents(spark.createDataFrame([], "doc_id long, text string")).collect() == []
