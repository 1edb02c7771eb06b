"""Method equivalence, edge cases, split and filter invariants, plans, and streams."""

import math

import pytest
from pyspark.sql import functions as F

import oracle
from keysplit import workloads
from keysplit.functions import around
from keysplit.model import filters
from keysplit.model.params import Workspace
from keysplit.operators import bitfilter as bf
from keysplit.operators import joins, overflow, setops
from keysplit.operators.joins import cogrouped_hash_join, join
from keysplit.operators.split import split, split_staged
from keysplit.plans.planner import OperandStats, choose_method, collect_stats, run_report
from keysplit.sources import tables
from keysplit.streaming import operators as st

D = "/root/testdata/sf0.001"


def bag(df):
    return sorted(map(tuple, df.collect()), key=repr)


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


@pytest.fixture(scope="module")
def con():
    return oracle.connection(D)


@pytest.mark.parametrize("name", ["join_null_keys__phf", "left_anti_customer_orders__nl", "divide_empty_divisor__ph", "setop_null_rows_difference__phf", "cost_vs_volume_even", "height_grid", "filter_survivors", "asof_events_orders"])
def test_queries_agree_with_sql(spark, con, name):
    assert oracle.compare(spark, con, D, workloads.queries()[name], workloads.oracle_sql()[name]) is None


WHOLE = [f"join_two_keys__{m}" for m in workloads.ALL] + [f"setop_null_rows_{op}__{m}" for op in ("union", "intersect", "difference") for m in workloads.ALL]
FILTERED = ["filter_serial", "filter_two_way", "filter_cascade", "overflow_simulated", *[f"join_orders_lineitem__{m}" for m in (*workloads.VARIANTS, "auto")], *[f"overflow_repair_{m}" for m in ("resplit", "multipass", "sort")]]
STREAMS = ["stream_sliding", "stream_sessions", "stream_stream_join", "stream_per_batch"]


@pytest.mark.parametrize("name", WHOLE + FILTERED + STREAMS)
def test_queries_over_all_rows_agree_with_sql(spark, con, name):
    assert oracle.compare(spark, con, D, workloads.queries()[name], workloads.oracle_sql()[name]) is None


def test_no_row_is_left_out_by_its_number(spark, con):
    pairs = con.execute("SELECT count(*) FROM lineitem a JOIN lineitem b USING (l_partkey, l_suppkey) WHERE a.l_orderkey <> b.l_orderkey").fetchone()[0]
    assert workloads.join_two_keys("ph", spark, D).agg(F.sum("pairs")).first()[0] == pairs
    early = con.execute("SELECT count(*) FROM orders WHERE o_orderdate < TIMESTAMP '1995-07-01'").fetchone()[0]
    lines, hit = con.execute("SELECT count(*), count(*) FILTER (l_orderkey IN (SELECT o_orderkey FROM orders WHERE o_orderdate < TIMESTAMP '1995-07-01')) FROM lineitem WHERE l_shipdate >= TIMESTAMP '1995-04-01'").fetchone()
    assert workloads.shipped_keys(spark, D).count() == lines and {r.k % 3 for r in workloads.shipped_keys(spark, D).collect()} == {0, 1, 2}
    last = workloads.filter_two_way(spark, D).where("round = 2").first()
    assert last.a_rows < early and hit <= last.b_rows < lines


def test_join_methods_agree(spark):
    rows = lambda n, m: spark.range(n).select(F.nullif(F.col("id") % m, F.lit(3)).alias("k"), F.col("id").alias(f"v{m}"))
    a, b = rows(60, 7), rows(90, 11)
    for how in ("inner", "left", "left_semi", "left_anti"):
        want = bag(join(a, b, "k", how, "sm"))
        for method, extra in (("nl", {}), ("nl", {"passes": 3}), ("ph", {}), ("ph", {"parts": 7, "fanout": 3}), ("phf", {"bits": 64}), ("phf", {"bits": 128, "seeds": (0, 1)})):
            if how == "left" and extra.get("passes"):
                continue
            assert bag(join(a, b, "k", how, method, **extra)) == want, (how, method, extra)
    assert bag(join(a, b, "k", "inner", "smf", rounds=2)) == bag(join(a, b, "k", "inner", "sm"))
    assert bag(cogrouped_hash_join(a, b, "k", 4)) == bag(join(a, b, "k", "inner", "sm"))
    for how in ("right", "full"):
        assert bag(join(a, b, "k", how, "ph")) == bag(join(a, b, "k", how, "sm"))
    with pytest.raises(ValueError):
        join(a, b, "k", "full", "phf")
    with pytest.raises(ValueError):
        join(a, a, "k")


def test_keys_of_any_type(spark):
    df = spark.sql("SELECT * FROM VALUES (map('a', 1), array(1.0D), -0.0D), (map('a', 1), array(1.0D), 0.0D), (map('b', 2), array(2.0D), double('NaN')) t(m, arr, x)")
    right = df.select("m", "arr", "x").withColumn("tag", F.lit(1))
    for key in ("m", "arr", "x"):
        assert join(df.select(key), right.select(key, "tag"), key, method="ph").count() == 5


def test_split_invariants(spark):
    df = spark.range(1000)
    for family in ("xx64", "modular"):
        cut = split(df, "id", 16, family=family).withColumn("p", F.spark_partition_id())
        assert cut.where("p <> bucket").count() == 0 and cut.count() == 1000
    for fanout in (2, 3, 5):
        specs, cut = split_staged(df, "id", 7, fanout, family="modular")
        assert bag(cut.select("id")) == bag(df) and cut.select("bucket").distinct().count() == 7
        assert len(specs) == max(x.depth for x in cut.select("depth").distinct().collect())


def test_filters_lose_no_match_and_follow_the_law(spark):
    a, b = spark.range(0, 3000, 3).withColumnRenamed("id", "k"), spark.range(20_000).withColumnRenamed("id", "k")
    bits = 4096
    filt = bf.build_filter(a, "k", bits)
    stats = bf.filter_stats(filt, bits, 1000).first()
    assert abs(stats.bits_set - stats.predicted) < 3 * math.sqrt(stats.predicted)
    row = bf.pass_through(b, a, "k", filt, bits, keys=1000).first()
    assert row.true_matches == 1000 and abs(row.survivors - row.predicted) < 0.05 * row.predicted
    assert bag(bf.apply_filter(b, "k", filt, bits).unionByName(bf.apply_filter(b, "k", filt, bits, keep="fail"))) == bag(b)
    counts = []
    for j in (1, 2, 3, 4):
        seeds = tuple(range(j))
        counts.append(bf.apply_filter(b, "k", bf.build_filter(a, "k", 8192, seeds), 8192, seeds).count())
        assert counts[-1] == pytest.approx(filters.survivors(20_000, 1000, 1000 * j, 8192) if j == 1 else 1000 + 19_000 * filters.serial_effect(j, 1000 / 8192), rel=0.06)
    assert counts == sorted(counts, reverse=True)
    x, y = bf.filter_exchange(a, b, "k", 2, bits)
    assert x.count() == 1000 and y.count() < row.survivors
    sizes = [q.count() for _, q in bf.split_filtered(a, b, "k", 3, 3, 1024)]
    assert sizes == sorted(sizes, reverse=True) and sizes[-1] >= 1000
    assert bf.choose_filter_side(a, b, "k") == "a" and bf.choose_filter_side(b, a, "k", "ndv") == "b"


def test_set_operations_edges(spark):
    none = spark.createDataFrame([], "k int")
    some = spark.createDataFrame([(1,), (1,), (None,)], "k int")
    for m in ("nl", "sm", "ph", "phf"):
        assert bag(setops.union(none, some, m)) == bag(some.distinct())
        assert bag(setops.intersect(none, some, m)) == [] and bag(setops.difference(some, none, m)) == bag(some.distinct())
        assert bag(setops.intersect(some, some, m)) == bag(some.distinct())
    with pytest.warns(UserWarning):
        setops.project(some, ["k"], "phf")
    with pytest.raises(ValueError):
        setops.project(some, [])


def test_plans(spark):
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        a, b = spark.range(100).select(F.col("id").alias("k"), F.lit(1).alias("x")), spark.range(900).select(F.col("id").alias("k"), F.lit(2).alias("y"))
        ph = plan(join(a, b, "k", method="ph", parts=8))
        assert ph.count("ShuffledHashJoin") == 1 and ph.count("Exchange") == 2
        assert "SortMergeJoin" in plan(join(a, b, "k", method="sm"))
        nl = plan(join(a, b, "k", method="nl", passes=2))
        assert nl.count("BroadcastHashJoin") == 2 and "hashpartitioning" not in nl
        phf = plan(join(a, b, "k", method="phf", parts=8))
        assert phf.count("ShuffledHashJoin") == 1 and phf.index("ShuffledHashJoin") < phf.index("BroadcastHashJoin") and "BuildLeft" in phf
        assert "BuildRight" in plan(join(b, a, "k", method="ph", parts=8))  # the smaller operand is held
        li = tables.read_table(spark, D, "lineitem")
        assert "ReadSchema: struct<l_orderkey:bigint>" in plan(bf.build_filter(li, "l_orderkey"))
    finally:
        spark.conf.unset("spark.sql.adaptive.enabled")


def exchanges(text):
    return text.count("Exchange ") - text.count("BroadcastExchange ") - text.count("ReusedExchange ")


def test_the_split_stays_under_every_operator(spark):
    """Operands are split once, by bucket, right below the hash join; nothing else moves."""
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        a, b = tables.read_table(spark, D, "customer").select(F.col("c_custkey").alias("k")), tables.read_table(spark, D, "orders").select(F.col("o_custkey").alias("k"))
        for m in ("ph", "phf"):
            for found in (
                join(a, b, "k", "left_semi", m, parts=8), join(a, b, "k", "left_anti", m, parts=8), join(a, b, "k", "inner", m, parts=8), setops.intersect(a, b, m, parts=8),
            ):
                text = plan(found)
                assert text.count("ShuffledHashJoin") == 1 and text.count("REPARTITION_BY_") == 2 == exchanges(text), text
        text = plan(setops.difference(b, a, "ph", parts=8))
        assert text.count("ShuffledHashJoin") == 1 and text.count("REPARTITION_BY_") == 2 == exchanges(text), text
        pairs = tables.read_table(spark, D, "orders").select("o_custkey", "o_orderpriority")
        for m in ("ph", "phf"):
            text = plan(setops.divide(pairs, pairs.select("o_orderpriority"), m, parts=8))
            assert "SortMergeJoin" not in text and "NestedLoop" not in text and text.count("REPARTITION_BY_") == 1, text
        for found in (setops.intersect(a, b, "sm"), setops.difference(a, b, "sm")):
            assert "Sort [" in plan(found) and "HashAggregate" not in plan(found) and "HashJoin" not in plan(found)
        folded = plan(setops.aggregate(b, ["k"], {"n": F.count("*")}, "sm"))
        assert "SortAggregate" in folded and "HashAggregate" not in folded
    finally:
        spark.conf.unset("spark.sql.adaptive.enabled")


def test_scans_grow_with_the_rounds_and_no_faster(spark):
    a, b = tables.read_table(spark, D, "orders").select(F.col("o_orderkey").alias("k")), tables.read_table(spark, D, "lineitem").select(F.col("l_orderkey").alias("k"))
    for rounds in (1, 2, 4):
        text = plan(join(a, b, "k", method="phf", parts=8, rounds=rounds, bits=1 << 12))
        assert text.count("orders.parquet") + text.count("lineitem.parquet") <= 4, text
    left, right = bf.split_filtered(a, b, "k", 4, 3, 1024, exchange=True)[-1]
    assert plan(right).count("lineitem.parquet") <= 2 and plan(right).count("orders.parquet") == 0
    with pytest.raises(ValueError):
        join(a, b, "k", "left", method="phf", stages=2)


def test_double_negation_agrees_with_division(spark):
    pairs = tables.read_table(spark, D, "events").select("user_id", "event_type")
    kinds = pairs.select("event_type").distinct()
    users = pairs.select("user_id").distinct()
    missing = users.crossJoin(kinds).exceptAll(pairs.distinct())
    want = bag(users.join(missing.select("user_id"), "user_id", "left_anti"))
    for m in workloads.ALL:
        assert bag(setops.divide(pairs, kinds, m)) == want


def test_overflow_and_planner(spark):
    got = {r.fill: r.pct for r in overflow.overflow_simulated(spark, [40], [0.7, 0.9, 1.0, 1.1], 300).collect()}
    for fill, pct in got.items():
        assert pct == pytest.approx(filters.overflow_pct_poisson(40, fill), abs=9)
    ws = Workspace(4096, 16)
    assert choose_method(OperandStats(1e5), OperandStats(1e5), ws).method == "nl"
    assert choose_method(OperandStats(1e6), OperandStats(9e6), ws).method == "ph"
    assert choose_method(OperandStats(1e6), OperandStats(1e6), ws, need_order=True).method == "sm"
    orders = tables.read_table(spark, D, "orders")
    assert collect_stats(orders, "o_custkey", "ndv").rows == 1500
    report = run_report(orders.select("o_orderkey", "o_orderstatus"), tables.read_table(spark, D, "lineitem").select("l_orderkey", "l_tax"), [("o_orderkey", "l_orderkey")], "ph")
    assert (report.rows_a, report.rows_b, report.rows_out) == (1500, 6000, 6000)


def test_surroundings(spark):
    a = spark.createDataFrame([(1, 0.0, 5.0), (2, 4.0, 12.0)], "i int, lo double, hi double")
    b = spark.createDataFrame([(7, 4.5, 11.0), (8, 12.0, 13.0)], "j int, bl double, bh double")
    assert sorted((r.i, r.j) for r in around.interval_join(a, b, ("lo", "hi"), ("bl", "bh"), 2.0).collect()) == [(1, 7), (2, 7)]


def test_sources(spark, tmp_path):
    orders = tables.read_table(spark, D, "orders").limit(50)
    for kind in ("csv", "json", "orc", "parquet"):
        tables.write_files(orders.select("o_orderkey", "o_orderstatus"), str(tmp_path / kind), kind)
        assert tables.read_files(spark, str(tmp_path / kind), kind, "o_orderkey bigint, o_orderstatus string").count() == 50
    tables.write_split(orders, str(tmp_path / "split"), "o_custkey", 4)
    assert spark.read.parquet(str(tmp_path / "split")).count() == 50
    assert tables.sql(spark, "SELECT /*+ SHUFFLE_HASH({o}) */ count(*) AS n FROM {o}", o=orders).first().n == 50


def run_stream(df, mode, name):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return df.sparkSession.table(name)


def test_streams_equal_batches(spark, tmp_path):
    events = tables.read_table(spark, D, "events").withColumn("ts", F.col("ts").cast("timestamp")).orderBy("ts")
    events.repartitionByRange(4, "ts").write.parquet(str(tmp_path / "e"))
    stream = lambda: tables.read_stream(spark, str(tmp_path / "e"), events.schema, 10)
    late = "3000 days"
    got = run_stream(st.stream_aggregate(stream(), "ts", late, ["event_type"], {"n": F.count("*")}, size="30 days"), "complete", "s_tumbling")
    want = events.groupBy(F.window("ts", "30 days").alias("w"), "event_type").agg(F.count("*").alias("n")).select("w.start", "w.end", "event_type", "n")
    assert bag(got) == bag(want)
    users = events.select("user_id").distinct().where("user_id % 2 = 0").withColumn("even", F.lit(True))
    got = run_stream(st.stream_join_static(stream(), users, "user_id", bits=1 << 12).select("event_id"), "append", "s_static")
    assert bag(got) == bag(events.where("user_id % 2 = 0").select("event_id"))
    got = run_stream(st.stream_project(stream(), ["user_id"], "ts", late).select("user_id"), "append", "s_project")
    assert bag(got) == bag(events.select("user_id").distinct())
    got = run_stream(st.stream_running(stream(), "user_id", "value"), "update", "s_running").groupBy("user_id").agg(F.max("n"))
    assert bag(got) == bag(events.groupBy("user_id").count())


@pytest.mark.parametrize("frequent", [False, True])
def test_nested_loop_holds_tables_of_bounded_size_in_turn(spark, frequent):
    """Files say little of the table that a broadcast makes: 1.5 million keys of 8 bytes make one of more than 128 MB."""
    rows = spark.range(1_500_000).select(F.when((F.col("id") < 900_000) & F.lit(frequent), F.lit(-1)).otherwise(F.col("id")).alias("k"), F.col("id").alias("v"))
    rows = rows.unionByName(spark.range(3).select(F.lit(None).cast("long").alias("k"), F.col("id").alias("v")))
    few = spark.createDataFrame([(7, "a"), (7, "b"), (1_200_000, "c"), (-5, "d"), (None, "e")], "k int, w string")
    seven = [] if frequent else [(7, "a"), (7, "b")]
    found = join(rows, few, "k", method="nl", needed=["k", "w"])
    assert "BroadcastExchange" not in plan(found)
    assert sorted(map(tuple, found.collect())) == [*seven, (1_200_000, "c")]
    assert join(rows, few, "k", method="nl", null_safe=True).count() == len(seven) + 4
    assert sorted(join(few, rows, "k", "left_semi", "nl").toPandas()["w"]) == [w for _, w in seven] + ["c"]
    assert sorted(join(few, rows, "k", "left_anti", "nl").toPandas()["w"]) == sorted({"a", "b", "d", "e"} - {w for _, w in seven})
    assert [r["w"] for r in join(few, rows, "k", "left_anti", "nl", null_safe=True).collect() if r["w"] in "de"] == ["d"]


@pytest.mark.parametrize("how", ["inner", "left_semi", "left_anti"])
def test_nested_loop_in_turn_makes_no_table_in_the_driver(spark, monkeypatch, how):
    """Nothing of a part is sent to the driver; the tasks of a pass hold it."""
    passes, write = [], joins.appended
    monkeypatch.setattr(joins, "appended", lambda found: passes.extend(found) or write(passes))
    monkeypatch.setattr(joins, "TABLE_BYTES", 1 << 20)
    monkeypatch.setattr(joins, "COUNTED_BYTES", 1 << 10)
    many = spark.range(30_000).select((F.col("id") % 20_000).alias("k"), F.col("id").alias("v"))
    few = spark.createDataFrame([(7, "a"), (7, "b"), (19_999, "c"), (-5, "d"), (None, "e")], "k int, w string")
    found = join(many, few, "k", how, "nl") if how == "inner" else join(few, many, "k", how, "nl")
    assert len(passes) > 1 and all("Broadcast" not in plan(x) and "ShuffledHashJoin" in plan(x) for x in passes)
    assert "".join(sorted(r["w"] for r in found.collect())) == {"inner": "aabbc", "left_semi": "abc", "left_anti": "de"}[how]


@pytest.mark.parametrize("how", ["inner", "left_semi", "left_anti"])
@pytest.mark.parametrize("frequent", [False, True])
def test_tasks_of_a_pass_share_the_held_part(spark, monkeypatch, how, frequent):
    """A part is copied to each task only if a frequent key of the other operand would keep one task busy."""
    passes, write = [], joins.appended
    monkeypatch.setattr(joins, "appended", lambda found: passes.extend(found) or write(passes))
    monkeypatch.setattr(joins, "TABLE_BYTES", 1 << 20)
    monkeypatch.setattr(joins, "COUNTED_BYTES", 1 << 10)
    held = spark.range(30_000).select((F.col("id") % 20_000).alias("k"), F.col("id").alias("v"))
    key = F.when(F.lit(frequent) & (F.col("id") < 9_000), 5).otherwise(F.nullif(F.col("id") * 2, F.lit(6)))
    other = spark.range(15_000).select(key.alias("k"), F.col("id").alias("w"))
    got = join(held, other, "k", how, "nl") if how == "inner" else join(other, held, "k", how, "nl")
    assert len(passes) > 1 and all(("Generate" in plan(x)) == frequent for x in passes)
    assert bag(got) == bag(join(held, other, "k", how, "sm") if how == "inner" else join(other, held, "k", how, "sm"))
