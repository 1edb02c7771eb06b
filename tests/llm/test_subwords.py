import numpy as np
from keysplit import _tokenizer_assets
import sentencepiece
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from keysplit.llm import subwords

PATH = _tokenizer_assets.path("piece_bpe_32k.model")
LIBRARY = sentencepiece.SentencePieceProcessor(model_file=PATH)
MODEL = subwords.SubwordModel(PATH)


def same(text):
    ids = np.frombuffer(MODEL.encode([text.encode()])[0], "<u4")
    assert ids.tolist() == LIBRARY.encode(text), text
    assert MODEL.decode(ids).decode() == text.replace("▁", " ")


def test_ids_equal_the_library(spark):
    for text in ["", " ", "   ", "a" + " " * 40 + "b", "x\n\n\ty", "<s> </s> <0x0A>", "日本語のテキスト", "▁a▁▁b", "é" * 300, "ab" * 3000, "\x00\x01", "🙂🙃", "aaaaaaaaaaaa bbbb"]:
        same(text)
    for row in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("text").collect():
        same(row.text)


@given(st.text(max_size=50) | st.text(alphabet="ab thein\n", max_size=80))
@settings(max_examples=300, deadline=None)
def test_any_text(text):
    same("".join(c for c in text if not 0xD800 <= ord(c) < 0xE000 and c != "\x00"))


def test_suffix_array_finds_every_place():
    data = np.frombuffer(b"banana\xffbandana\xffcabana", np.uint8)
    pieces = [b"ana", b"ban", b"a", b"nan", b"zz", b"bandana", b"a\xffcaban", b"c"]
    order = subwords.suffix_array(data, 9)
    low, high = subwords.ranges(data, order, pieces)
    for p, a, b in zip(pieces, low, high):
        assert sorted(order[a:b].tolist()) == [i for i in range(len(data)) if data[i:].tobytes().startswith(p)]


def test_frames(spark):
    docs = spark.createDataFrame([(1, "one two"), (2, None), (None, "x"), (1, "one two")], "doc_id long, text string").withColumn("ids", F.lit("clash"))
    coded = subwords.encode(docs)
    assert sorted(((r.doc_id or 0), r.text) for r in subwords.decode(coded).collect()) == [(0, "x"), (1, "one two"), (1, "one two"), (2, "")]
    assert all(r.round_trip for r in subwords.digests(docs).collect())
    assert subwords.digests(docs.limit(0)).collect() == []
