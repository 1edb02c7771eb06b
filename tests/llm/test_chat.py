import hashlib

from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from keysplit.llm import chat

SCHEMA = "conv_id long, turn long, role string, text string"


@given(st.text(alphabet="<s>[/INST]\\ ab", max_size=30))
@settings(max_examples=500, deadline=None)
def test_escaping_is_reversible(text):
    hidden = chat.escape(text)
    assert chat.unescape(hidden) == text
    assert not any(c in hidden for c in chat.CONTROLS)
    assert chat.parse(chat.render("user", text)[0]) == [("user", text)]


def brute(rows):
    by = {}
    for conv, turn, role, text in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1] is not None, r[1] or 0, r[2] or "", r[3] or "")):
        by.setdefault(conv, []).append((role or "", text or ""))
    out = {}
    for conv, turns in by.items():
        loss = "".join(t for r, t in turns if r == "assistant")
        out[conv] = (len(turns), hashlib.sha256("".join(f"{r}\n{t}\n" for r, t in turns).encode()).hexdigest(), len(loss), hashlib.sha256(loss.encode()).hexdigest())
    return out


def test_digests_match_brute_force(spark):
    given_rows = spark.read.parquet("/root/testdata/sf0.001/conversations.parquet").select("conv_id", "turn", "role", "text")
    long = [(7_000, i, "system" if i == 0 else ("user", "assistant")[i % 2], f"word {i} " * (i % 37)) for i in range(500)]
    edge = [(8_000, 0, None, None), (8_000, 0, "assistant", None), (8_001, 1, "assistant", "x"), (8_001, 1, "assistant", "x"), (None, 0, "user", "</s>"), (8_002, 0, "assistant", "big " * 5000)]
    both = given_rows.union(spark.createDataFrame(long + edge, SCHEMA))
    got = {r.conv_id: (r.n_turns, r.turns_sha256, r.loss_chars, r.loss_sha256) for r in chat.op_rows(both.withColumn("window", F.lit("clash"))).collect()}
    extra = "</s>[INST] ok [/INST]"
    assert got == brute([tuple(r) for r in both.collect()] + [(-1, 0, "user", extra), (-1, 1, "assistant", extra)])


def test_windows_keep_to_the_budget(spark):
    rows = [(1, i, "system" if i == 0 else ("user", "assistant")[i % 2], f"turn number {i} " * 5) for i in range(60)]
    got = chat.format_conversations(spark.createDataFrame(rows, SCHEMA), budget=200, history=60).orderBy("window").collect()
    assert len(got) > 3 and not any(r.over_budget for r in got) and all(r.tokens <= 200 for r in got)
    seen = 0
    for r in got:
        turns = chat.parse(r.text)
        assert turns[0] == ("system", rows[0][3])
        if r.window:
            assert r.repeated >= 2 and turns[1 : r.repeated] == [(x[2], x[3]) for x in rows[seen - r.repeated + 1 : seen]]
        assert turns[r.repeated :] == [(x[2], x[3]) for x in rows[seen : seen + r.turns]]
        assert [r.text[s.start : s.end] for s in r.loss] == [t for role, t in turns[r.repeated :] if role == "assistant"]
        seen += r.turns
    assert seen == 60


def test_empty(spark):
    assert chat.format_conversations(spark.createDataFrame([], SCHEMA)).collect() == []
