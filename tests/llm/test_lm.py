import math
import pickle
import tracemalloc
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from keysplit.llm import lm


def mixer_of(texts, slots=lm.SLOT_BITS):
    rows = [lm.sequence(t) for t in texts]
    code = lm.byte_code(rows, slots, least=5)
    counts = np.zeros((lm.MODELS, 2 << slots), np.int32)
    lm._count(rows, code, counts)
    weights, tables = lm.fit_weights(rows, code, counts)
    return lm.ContextMixer(code, tables, weights)


def test_code_is_a_prefix_code():
    for rows in ([], [b"the cat sat on the mat " * 40, b"\xc3\xa9t\xc3\xa9 " * 60]):
        code = lm.byte_code(rows)
        assert len(code.sizes) == 256 * (code.states.max() + 1) and (len(code.sizes) > 256) == bool(rows)
        for state in range(len(code.sizes) // 256):
            words = {tuple(code.bits[code.starts[k] :][: code.sizes[k]]) for k in range(state << 8, (state + 1) << 8)}
            assert len(words) == 256 and math.isclose(sum(2.0 ** -len(w) for w in words), 1)
            assert not any(w[:k] in words for w in words for k in range(1, len(w)))


def symbol_of(flat, i, code):
    """The symbol of byte i from the byte before it; none counts as 0."""
    return int(code.states[int(flat[i - 1]) if i else 0]) << 8 | int(flat[i])


def test_next_byte_probabilities_sum_to_one():
    mixer = mixer_of([b"the cat sat on the mat", b"the dog sat on the log"] * 5)
    for before in (b"", b"the c", b"on the mat and a much longer start of a text"):
        one = [lm.scores([before + bytes([b])], mixer)[0] for b in range(256)]
        assert sum(10.0 ** (x - lm.scores([before], mixer)[0] if before else x) for x in one) == pytest.approx(1, abs=1e-4)


def slow_score(text, mixer):
    """The same model a bit at a time, for a text of at most one step: no weight changes before its end."""
    flat, offsets = lm._joined([text])
    hashed, gate, _ = lm.contexts(flat, offsets, mixer.code.slot_bits)
    total = 0.0
    for i, byte in enumerate(flat.tolist()):
        symbol = symbol_of(flat, i, mixer.code)
        assert symbol & 255 == byte
        first, size = int(mixer.code.starts[symbol]), int(mixer.code.sizes[symbol])
        known = 0
        for j in range(size):
            rank = 254 - int(mixer.code.nodes[first + j])
            node = rank if rank < lm.LINE else (rank * 0x9E3779B1 % 2**32) >> (32 - mixer.code.slot_bits)
            x = [float(mixer.tables[m][int(hashed[m][i]) ^ node]) / 16 for m in range(lm.MODELS)]
            if j == 0:
                known = (x[-2] != 0) + 2 * (x[-1] != 0)
            odds = sum(w * v for w, v in zip(mixer.weights[int(gate[i]) * 4 + known].tolist(), x))
            odds = min(max(odds, 0.5 - lm.BUCKETS / 2), lm.BUCKETS / 2 - 0.5)
            p = 1 / (1 + math.exp(-odds))
            total += math.log10(p if mixer.code.bits[first + j] else 1 - p)
    return total


def test_score_equals_a_plain_loop():
    for slots in (lm.SLOT_BITS, lm.MOST_SLOT_BITS):
        mixer = mixer_of([b"the cat sat on the mat", b"the dog sat on the log", b"Zzz xyz"] * 5, slots)
        for text in (b"\n", b"the cat \n", b"a dog that sat on the mat, at last \n"):
            assert lm.scores([text], mixer)[0] == pytest.approx(slow_score(text, mixer), rel=1e-4)


def slow_counts(rows, code):
    """Zeros and ones of each slot, a bit at a time."""
    found = Counter()
    for row in rows:
        flat, offsets = lm._joined([row])
        hashed = lm.contexts(flat, offsets, code.slot_bits)[0]
        for i in range(len(flat)):
            symbol = symbol_of(flat, i, code)
            first = int(code.starts[symbol])
            for j in range(int(code.sizes[symbol])):
                for m in range(lm.MODELS):
                    found[m, 2 * (int(hashed[m][i]) ^ int(code.places[first + j])) + int(code.bits[first + j])] += 1
    return found


def test_counts_equal_a_plain_loop(monkeypatch):
    rows = [lm.sequence(t) for t in (b"", b"the cat sat on the mat " * 3, b"a rather long row, cut into windows " * 9, b"\xff\x00 odd", b"the cat")]
    code = lm.byte_code(rows, least=5)
    want = slow_counts(rows, code)
    for groups, size in ((lm.COUNTED, lm.COUNT_GROUP), (3, 100), (1, 40)):
        monkeypatch.setattr(lm, "COUNTED", groups)
        monkeypatch.setattr(lm, "COUNT_GROUP", size)
        monkeypatch.setattr(lm, "PART", size)
        tables = np.zeros((lm.MODELS, 2 << lm.SLOT_BITS), np.int32)
        lm._count(rows, code, tables)
        assert {(int(m), int(c)): int(tables[m, c]) for m, c in zip(*np.nonzero(tables))} == want


def test_blocks_of_counts_come_back():
    for most in (1, 255, 256, 70_000, 2**40):
        block = np.arange(2 << lm.BLOCK_BITS, dtype=np.int64) % 3
        block[5] = most
        assert (lm.unpacked(lm.packed(block)) == block).all()


def test_tables_grow_with_the_input():
    sizes = [lm.slot_bits(n) for n in (0, 10**5, 2 * 10**6, 10**7, 10**12)]
    assert sizes == sorted(sizes) and sizes[0] == lm.SLOT_BITS and sizes[-1] == lm.MOST_SLOT_BITS and sizes[1] < sizes[2] < sizes[3]


def test_windows_of_a_long_row_agree_with_short_ones(monkeypatch):
    mixer = mixer_of([b"alpha beta gamma delta " * 50])
    text = lm.sequence(b"beta gamma alphabet " * 300)
    whole = lm.scores([text], mixer)[0]
    monkeypatch.setattr(lm, "WINDOW", 2048)
    assert lm.scores([text], mixer)[0] == pytest.approx(whole, rel=1e-4)


def test_all_orders_predict_and_weights_change_within_a_short_text():
    assert set(lm.ORDERS) >= {2, 3, 4, 6} and lm.MODELS == len(lm.ORDERS) + 2
    rows = [lm.sequence(b"qzxv qzxv words that the model does not expect at all, written once " * 2)[:100]]
    mixer = mixer_of([b"the cat sat on the mat"] * 5)
    lanes = lm.Lanes(1, mixer)
    flat, offsets = lm._joined(rows)
    lm.log2_probability(flat[:64], np.array([0, 64]), mixer, lanes)
    early = lanes.weights.copy()
    assert np.abs(early - mixer.weights).max() > 0
    assert lm._steps(len(flat)).tolist() == [0, 64]  # bytes from 64 on are read with the weights learned before


def test_base_is_exact_and_the_model_beats_it(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    docs = docs.union(spark.createDataFrame([(900_010, None), (900_011, ""), (900_012, "Zzz neverseen  word"), (None, "x"), (900_012, "again")], docs.schema)).withColumn("score", F.lit("clash"))
    rows = [(r.doc_id, (r.text or "").encode()) for r in docs.select("doc_id", "text").collect()]
    held = lambda i: zlib.crc32(("null" if i is None else str(i)).encode()) % 10 == 0
    words = lambda t: [*t.lower().split(), None]
    c = Counter(w for i, t in rows if not held(i) for w in words(t))
    n, v = sum(c.values()), len(c)
    want = sorted((i if i is not None else -1, held(i), len(words(t)), sum(c[w] > 0 for w in words(t)), n, round(sum(math.log10((c[w] + 0.1) / (n + 0.1 * (v + 1))) for w in words(t)), 6)) for i, t in rows)
    for frequent in (300_000, 50):
        got = lm.score(docs, "pmod(crc32(coalesce(cast(doc_id as string), 'null')), 10) = 0", frequent=frequent).collect()
        assert sorted((r.doc_id if r.doc_id is not None else -1, r.held_out, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 6)) for r in got) == want
        assert sum(r.score for r in got if r.held_out) > sum(r.base_score for r in got if r.held_out)
        assert all(r.score < 0 and math.isfinite(r.score) for r in got)


def test_empty(spark):
    assert lm.op_rows(spark.createDataFrame([], "doc_id long, text string")).collect() == []


def test_code_and_weights_come_from_all_training_texts(spark):
    texts = ["the long text alone " * 4000, None, "", *(f"row {i} of many: {i * 7919} the cat" for i in range(400)), "qzqz " * 60]
    docs = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string").repartition(3, "doc_id")
    mixer, tokens = lm.fit(docs, sum(len(t or "") for t in texts))
    code = lm.code_of(lm.byte_pairs([lm.sequence((t or "").encode()) for t in texts]), lm.SLOT_BITS)
    assert all((getattr(mixer.code, k) == getattr(code, k)).all() for k in ("sizes", "nodes", "bits", "states"))
    assert mixer.code.states[ord("q")] and mixer.code.states[ord("g")]  # bytes of the last and of the first text alone
    rows = [lm.sequence((t or "").encode()) for t in texts]
    counts = np.zeros((lm.MODELS, 2 << lm.SLOT_BITS), np.int32)
    lm._count(rows, code, counts)
    weights, tables = lm.fit_weights(rows, code, counts)
    assert (mixer.tables == tables).all() and np.allclose(mixer.weights, weights, atol=1e-3)
    assert {bytes(r.token): r.n for r in tokens.collect()} == Counter(w for t in texts for w in (t or "").encode().lower().split())


def test_slopes_equal_a_plain_loop():
    rows = [lm.sequence(t) for t in (b"", b"the cat sat on the mat " * 3, b"the dog sat", b"\xff\x00 odd")]
    code = lm.byte_code(rows, least=5)
    counts = slow_counts(rows, code)
    tables = np.zeros((lm.MODELS, 2 << lm.SLOT_BITS), np.int32)
    lm._count(rows, code, tables)
    weights = np.random.default_rng(0).random((lm.GATES, lm.MODELS))
    want = np.zeros((lm.GATES, lm.MODELS + 1, lm.MODELS))
    for row in rows:
        flat, offsets = lm._joined([row])
        hashed, gate, _ = lm.contexts(flat, offsets, code.slot_bits)
        for i in range(len(flat)):
            symbol, known = symbol_of(flat, i, code), 0
            for j in range(int(code.sizes[symbol])):
                place, bit = int(code.places[code.starts[symbol] + j]), int(code.bits[code.starts[symbol] + j])
                x = np.zeros(lm.MODELS)
                for m in range(lm.MODELS):
                    n = [counts[m, 2 * (int(hashed[m][i]) ^ place) + b] - (b == bit) for b in range(2)]
                    x[m] = round(min(max(math.log((n[1] + lm.ALPHA) / (n[0] + lm.ALPHA)) * 16, -127), 127)) / 16
                if j == 0:
                    known = (x[-2] != 0) + 2 * (x[-1] != 0)
                g = int(gate[i]) * 4 + known
                p = 1 / (1 + math.exp(-weights[g] @ x))
                want[g, 0] += x * (bit - p)
                want[g, 1:] += p * (1 - p) * np.outer(x, x)
    assert np.allclose(lm.slopes(rows, code, lm.both_tables(tables, code)[1], weights), want, atol=1e-2)


def test_a_pass_reads_each_text_once(spark):
    docs = spark.createDataFrame([(f"text {i}",) for i in range(50)], "text string").repartition(3)
    read = spark.sparkContext.accumulator(0)

    def made(rows):
        read.add(len(rows))
        return np.array([len(rows)])

    assert lm.summed(docs, made).tolist() == [50] and read.value == 50


def test_bits_by_depth_equal_a_plain_loop():
    rows = [lm.sequence(t) for t in (b"the cat sat on the mat " * 9, b"", b"\xff\x00 odd")]
    code = lm.byte_code(rows, least=5)
    flat, offsets = lm._joined(rows)
    symbol = lm.symbols(flat, lm.contexts(flat, offsets, code.slot_bits)[2], code)
    order = lm.longest_first(np.arange(len(symbol)) % 3, code.sizes.take(symbol))
    for group in range(3):
        some = symbol[order[order % 3 == group]]
        sizes = code.sizes.take(some)
        assert (np.diff(sizes.astype(int)) <= 0).all() and (order[order % 3 == group] == [i for i in order if i % 3 == group]).all()
        deep, taken = lm.spelled(some, sizes, code)
        bits = [(i, j) for j in range(int(sizes[0])) for i in range(len(some)) if sizes[i] > j]
        assert [sum(k == j for _, k in bits) for j in range(len(deep))] == deep
        assert taken.tolist() == [int(code.steps[code.starts[some[i]] + j]) for i, j in bits]
        assert lm.with_bits(np.multiply, some, taken.astype(np.int64), deep, np.empty(len(taken), np.int64)).tolist() == [int(some[i]) * int(code.steps[code.starts[some[i]] + j]) for i, j in bits]
        assert lm.folded(np.add, np.zeros(len(some), np.int64), taken, deep).tolist() == [sum(int(code.steps[code.starts[s] + j]) for j in range(int(n))) for s, n in zip(some, sizes)]


def test_a_task_has_each_context_in_one_line_of_the_cache():
    mixer = mixer_of([b"the cat sat on the mat"] * 5)
    sent = pickle.loads(pickle.dumps(mixer))
    assert (sent.tables == mixer.tables).all() and sent.tables.ctypes.data % lm.LINE == 0


def test_improbable_texts_have_finite_scores():
    assert lm.log2(np.array([1.0, 2.0**200])).tolist() == [0, 200] and lm.log2(np.array([1.0, 8.0])) == pytest.approx([0, 3])


def test_counts_of_two_bytes_lose_nothing():
    rng = np.random.default_rng(5)
    rows = [b"a" * 300_000 + b"\n", *[bytes(rng.integers(97, 101, 2_000, np.uint8)) + b"\n" for _ in range(150)]]
    code = lm.byte_code(rows, 16)
    wide, low = np.zeros((lm.MODELS, 2 << 16), np.int64), np.zeros((lm.MODELS, 2 << 16), np.uint16)
    carried = [[] for _ in range(lm.MODELS)]
    for some in (rows[:1], rows[1:80], rows[80:], *[rows[1:40]] * 3):
        lm._count(some, code, wide)
        lm._count(some, code, low, carried)
    assert wide.max() > 1 << 16 and any(carried)
    for model in range(lm.MODELS):
        halves = [lm.whole_counts(low[model], carried[model], a, a + (1 << 16)) for a in (0, 1 << 16)]
        assert (np.concatenate(halves) == wide[model]).all()
    held = []
    for _ in range(5):  # small parts that pass 2^16 together
        lm.add_counts(one := low[0], held, np.array([7, 7, 9]), np.array([20_000, 20_000, 1]))
    assert held and lm.whole_counts(one, carried[0] + held, 7, 8)[0] == wide[0, 7] + 200_000


def test_counting_holds_little_beside_contexts_and_tables():
    rng = np.random.default_rng(3)
    rows = [bytes(rng.integers(97, 123, 60_000, np.uint8)) + b"\n" for _ in range(lm.COUNTED)]
    code = lm.byte_code(rows)
    low, carried = np.zeros((lm.MODELS, 2 << code.slot_bits), np.uint16), [[] for _ in range(lm.MODELS)]
    tracemalloc.start()
    lm._count(rows, code, low, carried)
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert most < 70 * sum(map(len, rows))  # 103 before


def test_blocks_of_counts_reach_a_task_in_small_batches(spark, monkeypatch):
    rows = [(0, m, b, bytearray(lm.packed(np.full(2 << lm.BLOCK_BITS, m + 1)))) for m in range(lm.MODELS) for b in range(64)] * 2
    partial, most, before = spark.createDataFrame(rows, "kind int, model int, block int, data binary"), [], spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    real = lm.cut
    monkeypatch.setattr(lm, "cut", lambda df: (most.append(int(spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch"))), real(df))[1])
    tables = list(lm.merged_tables(partial, lm.SLOT_BITS))
    assert all((t == 2 * (m + 1)).all() for m, t in enumerate(tables))
    assert most == [64] and spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch") == before
