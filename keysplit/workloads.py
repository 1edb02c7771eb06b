"""Experiment workloads on the given tables, shared by the driver queries and the bench.

Every relational workload runs by each legal method as `name__method`; all share one SQL text.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import partial, reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import around, samples
from .functions.keys import modular_coefficients
from .model import figures
from .operators import bitfilter as bf
from .operators import overflow, setops
from .operators.joins import join, salted_join
from .operators.split import bucket_histogram, split, split_staged
from .sources.tables import read_table
from .streaming import replays

Query = Callable[[SparkSession, str], DataFrame]
ALL = ("nl", "sm", "ph", "phf")
MODULAR_BITS = 4096


def t(spark: SparkSession, d: str, name: str, *cols: str) -> DataFrame:
    df = read_table(spark, d, name)
    return df.select(*cols) if cols else df


def money(c: Column) -> Column:
    """Sums of decimals don't depend on the order of rows."""
    return F.sum(c.cast("decimal(18,2)")).cast("double")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return join_orders_lineitem("phf", spark, sf_dir)


# ---- joins


#: variants of a method: its options
VARIANTS = {
    "nl_passes": {"method": "nl", "passes": 3},
    "ph_staged": {"method": "ph", "parts": 9, "fanout": 3},
    "phf_rounds": {"method": "phf", "rounds": 2, "bits": 1 << 18},
    "phf_serial": {"method": "phf", "seeds": (0, 1, 2), "bits": 1 << 18},
    "phf_staged": {"method": "phf", "stages": 2, "fanout": 4, "bits": 1 << 16},
}


def by(m: str) -> dict:
    return VARIANTS.get(m, {"method": m})


def join_orders_lineitem(m: str, s: SparkSession, d: str) -> DataFrame:
    o = t(s, d, "orders", "o_orderkey", "o_orderpriority", "o_orderdate").where("o_orderdate < '1995-07-01'").drop("o_orderdate")
    li = t(s, d, "lineitem", "l_orderkey", "l_extendedprice")
    rows = join(o, li, [("o_orderkey", "l_orderkey")], **{"bits": 1 << 20, **by(m)})
    return rows.groupBy("o_orderpriority").agg(F.count("*").alias("n"), money(F.col("l_extendedprice")).alias("revenue"))


def join_rows_orders_lineitem(m: str, s: SparkSession, d: str) -> DataFrame:
    """The joined rows themselves."""
    o, li = t(s, d, "orders", "o_orderkey", "o_orderstatus"), t(s, d, "lineitem", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber")
    return join(o, li, [("o_orderkey", "l_orderkey")], **by(m))


def join_two_keys(m: str, s: SparkSession, d: str) -> DataFrame:
    """The self join of all line items by part and supplier."""
    li = t(s, d, "lineitem", "l_partkey", "l_suppkey", "l_orderkey")
    rows = join(li.withColumnRenamed("l_orderkey", "first_order"), li, ["l_partkey", "l_suppkey"], method=m).where("first_order <> l_orderkey")
    return rows.groupBy("l_suppkey").agg(F.count("*").alias("pairs"))


def join_customer_orders_uneven(m: str, s: SparkSession, d: str) -> DataFrame:
    rows = join(t(s, d, "customer", "c_custkey", "c_mktsegment"), t(s, d, "orders", "o_custkey"), [("c_custkey", "o_custkey")], method=m)
    return rows.groupBy("c_mktsegment").agg(F.count("*").alias("n"))


def first_lines(s: SparkSession, d: str) -> DataFrame:
    li = t(s, d, "lineitem", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")
    return li.groupBy("l_orderkey").agg(F.min(F.struct("l_linenumber", "l_partkey", "l_suppkey")).alias("f")).select("l_orderkey", "f.l_partkey")


def join_even_orders_firstline(m: str, s: SparkSession, d: str) -> DataFrame:
    rows = join(t(s, d, "orders", "o_orderkey", "o_orderstatus"), first_lines(s, d), [("o_orderkey", "l_orderkey")], **by(m))
    return rows.groupBy("o_orderstatus").agg(F.count("*").alias("n"), F.sum("l_partkey").alias("parts"))


def join_uneven_lineitem(m: str, s: SparkSession, d: str) -> DataFrame:
    li = t(s, d, "lineitem", "l_orderkey", "l_partkey").withColumn("tenth", F.pmod(F.col("l_orderkey") * 7 + F.col("l_partkey") * 3, F.lit(10)))
    a = li.where("tenth = 0").select("l_orderkey", F.col("l_partkey").alias("a_part"))
    rows = join(a, li.where("tenth <> 0").drop("tenth"), "l_orderkey", **by(m))
    return rows.groupBy(F.pmod("l_orderkey", F.lit(10)).alias("digit")).agg(F.count("*").alias("n"), F.sum("a_part").alias("parts"))


def join_documents_labels(m: str, s: SparkSession, d: str) -> DataFrame:
    rows = join(t(s, d, "labels", "doc_id", "quality"), t(s, d, "documents", "doc_id", "lang", "text"), "doc_id", method=m)
    return rows.groupBy("lang", "quality").agg(F.count("*").alias("n"), F.sum(F.length("text")).alias("chars"))


def join_null_keys(m: str, s: SparkSession, d: str) -> DataFrame:
    a = t(s, d, "customer", "c_custkey").select(F.nullif(F.col("c_custkey") % 5, F.lit(0)).alias("k")).distinct()
    b = t(s, d, "orders", "o_custkey").select(F.nullif(F.col("o_custkey") % 7, F.lit(0)).alias("k"))
    return join(a, b, "k", method=m).groupBy("k").agg(F.count("*").alias("n"))


def join_null_safe(m: str, s: SparkSession, d: str) -> DataFrame:
    """Null keys meet each other."""
    a = t(s, d, "customer", "c_custkey").select(F.nullif(F.col("c_custkey") % 5, F.lit(0)).alias("k")).distinct()
    b = t(s, d, "orders", "o_custkey").select(F.nullif(F.col("o_custkey") % 7, F.lit(0)).alias("k"))
    return join(a, b, "k", method=m, null_safe=True).groupBy("k").agg(F.count("*").alias("n"))


def join_empty_side(m: str, s: SparkSession, d: str) -> DataFrame:
    return join(t(s, d, "customer", "c_custkey").where("c_custkey < 0"), t(s, d, "orders", "o_custkey"), [("c_custkey", "o_custkey")], method=m).groupBy("c_custkey").agg(F.count("*").alias("n"))


def hot(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    key = F.when(F.col("l_linenumber") % 2 == 0, F.lit(0).cast("bigint")).otherwise(F.col("l_orderkey"))
    return t(s, d, "orders", "o_orderkey", "o_orderstatus"), t(s, d, "lineitem").select(key.alias("o_orderkey"), "l_quantity")


def join_hot_key(m: str, s: SparkSession, d: str) -> DataFrame:
    a, b = hot(s, d)
    rows = salted_join(a, b, "o_orderkey") if m == "salted" else join(a, b, "o_orderkey", method=m)
    return rows.groupBy("o_orderstatus").agg(F.count("*").alias("n"), money(F.col("l_quantity")).alias("quantity"))


def kinds(how: str, m: str, s: SparkSession, d: str) -> DataFrame:
    """Semi, anti and outer joins of rich customers and urgent orders."""
    c = t(s, d, "customer", "c_custkey", "c_acctbal").where("c_acctbal > 5000").select("c_custkey")
    o = t(s, d, "orders", "o_custkey", "o_orderkey", "o_orderpriority").where("o_orderpriority = '1-URGENT'").select("o_custkey", "o_orderkey")
    rows = join(c, o, [("c_custkey", "o_custkey")], how, m)
    if how in ("left_semi", "left_anti"):
        return rows
    return rows.groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


# ---- set operations, projection, division, grouping


def custs(s: SparkSession, d: str, priority: str) -> DataFrame:
    return t(s, d, "orders", "o_custkey", "o_orderpriority").where(F.col("o_orderpriority") == priority).select("o_custkey")


def urgent_low(op: str, m: str, s: SparkSession, d: str) -> DataFrame:
    a, b = custs(s, d, "1-URGENT"), custs(s, d, "5-LOW")
    a, b = (b, a) if op == "difference_back" else (a, b)
    return {"union": setops.union, "intersect": setops.intersect, "difference": setops.difference, "difference_back": setops.difference}[op](a, b, m, parts(m))


def bags(op: str, s: SparkSession, d: str) -> DataFrame:
    f = {"union": setops.union_all, "intersect": setops.intersect_all, "difference": setops.difference_all}[op]
    return f(custs(s, d, "1-URGENT"), custs(s, d, "5-LOW"))


SETOPS = {"union": setops.union, "intersect": setops.intersect, "difference": setops.difference}


def null_rows(op: str, m: str, s: SparkSession, d: str) -> DataFrame:
    """All orders, those before 1998 against those since, with nulls in both columns."""
    o = t(s, d, "orders", "o_custkey", "o_orderstatus", "o_orderdate")
    row = lambda when: o.where(when).select(F.nullif(F.col("o_custkey") % 40, F.lit(0)).alias("a"), F.nullif(F.col("o_orderstatus"), F.lit("F")).alias("b"))
    return SETOPS[op](row("o_orderdate < '1998-01-01'"), row("o_orderdate >= '1998-01-01'").where("a is null or a % 3 <> 0"), m)


def multi_column(op: str, m: str, s: SparkSession, d: str) -> DataFrame:
    """Parts and suppliers of returned line items against those of others."""
    li = t(s, d, "lineitem", "l_partkey", "l_suppkey", "l_returnflag")
    a, b = (li.where(w).select("l_partkey", "l_suppkey") for w in ("l_returnflag = 'R'", "l_returnflag <> 'R'"))
    return SETOPS[op](a, b, m)


def parts(m: str) -> int | None:
    """Buckets of a split; other methods take none."""
    return 16 if m == "ph" else None


def project_order_custkeys(m: str, s: SparkSession, d: str) -> DataFrame:
    return setops.project(t(s, d, "orders"), ["o_custkey"], m, parts(m), passes=3 if m == "nl" else 1)


def project_part_brand_type(m: str, s: SparkSession, d: str) -> DataFrame:
    return setops.project(t(s, d, "part"), ["p_brand", "p_type"], m, parts(m), passes=2 if m == "nl" else 1)


def project_document_text(m: str, s: SparkSession, d: str) -> DataFrame:
    return setops.project(t(s, d, "documents", "text").select(F.md5("text").alias("text_md5")), ["text_md5"], m, parts(m))


def divide_customers(variant: str, m: str, s: SparkSession, d: str) -> DataFrame:
    pairs = t(s, d, "orders", "o_custkey", "o_orderpriority")
    divisor = t(s, d, "orders", "o_orderpriority")
    if variant == "empty_divisor":
        divisor = divisor.where("false")
    by = "divisor" if m == "by_divisor" else "quotient"
    return setops.divide(pairs, divisor if variant == "duplicate_divisor" else divisor.distinct(), "ph" if m == "by_divisor" else m, by)


def divide_suppliers(m: str, s: SparkSession, d: str) -> DataFrame:
    parts = t(s, d, "part", "p_partkey", "p_size", "p_brand").where("p_size = 50 and p_brand = 'Brand#1'").select(F.col("p_partkey").alias("l_partkey"))
    return setops.divide(t(s, d, "lineitem", "l_suppkey", "l_partkey"), parts, m)


def divide_users(m: str, s: SparkSession, d: str) -> DataFrame:
    e = t(s, d, "events", "user_id", "event_type")
    return setops.divide(e, e.select("event_type").distinct(), m)


def agg_lineitem_flags(m: str, s: SparkSession, d: str) -> DataFrame:
    aggs = {"n": F.count("*"), "quantity": money(F.col("l_quantity")), "price": money(F.col("l_extendedprice"))}
    return setops.aggregate(t(s, d, "lineitem"), ["l_returnflag", "l_linestatus"], aggs, m, passes=3)


def agg_orders_by_customer(m: str, s: SparkSession, d: str) -> DataFrame:
    return setops.aggregate(t(s, d, "orders"), ["o_custkey"], {"n": F.count("*"), "spent": money(F.col("o_totalprice"))}, m, parts(m), 3)


def agg_events_user_type(m: str, s: SparkSession, d: str) -> DataFrame:
    return setops.aggregate(t(s, d, "events"), ["user_id", "event_type"], {"n": F.count("*"), "most": F.max("value")}, m, parts(m), 3)


def agg_distinct_suppliers(m: str, s: SparkSession, d: str) -> DataFrame:
    return setops.aggregate(t(s, d, "lineitem"), ["l_partkey"], {"suppliers": F.count_distinct("l_suppkey")}, m, parts(m))


def estimate_groups(how: str, s: SparkSession, d: str) -> DataFrame:
    rows = t(s, d, "lineitem", "l_partkey", "l_suppkey")
    found = setops.estimate_groups(rows, ["l_partkey", "l_suppkey"], how)
    if how == "hll":  # a sketch can't be replayed; its error can be checked
        exact = rows.agg(F.count_distinct("l_partkey", "l_suppkey").alias("exact"))
        return found.join(F.broadcast(exact)).select("exact", "upper_bound", (F.abs(F.col("est_groups") - F.col("exact")) <= 0.08 * F.col("exact")).alias("near"))
    return found


# ---- splitting and overflow


def split_mod3_orders(s: SparkSession, d: str) -> DataFrame:
    return bucket_histogram(split(t(s, d, "orders", "o_custkey"), "o_custkey", 3, family="modular"))


def split_mod3_join(s: SparkSession, d: str) -> DataFrame:
    """The whole join counted bucket by bucket."""
    c, o = t(s, d, "customer", "c_custkey"), t(s, d, "orders", "o_custkey")
    rows = join(c, o, [("c_custkey", "o_custkey")], method="ph", parts=3, family="modular")
    return rows.groupBy(F.pmod("c_custkey", F.lit(3)).cast("int").alias("bucket")).agg(F.count("*").alias("n"))


def split_staged_lineitem(fanout: int, s: SparkSession, d: str) -> DataFrame:
    _, rows = split_staged(t(s, d, "lineitem", "l_orderkey"), "l_orderkey", 7, fanout, family="modular")
    return rows.groupBy("bucket", "depth").agg(F.count("*").alias("n"))


def overflow_orders_modular(s: SparkSession, d: str) -> DataFrame:
    cut = split(t(s, d, "orders", "o_custkey"), "o_custkey", 64, family="modular", exchange=False)
    return overflow.overflow_report(cut, 240).select("capacity", "buckets", "overflowing", F.round("pct", 3).alias("pct"))


FILLS = [0.70, 0.75, 0.80, 0.85, 0.90, 0.95, 1.00, 1.05, 1.10]


def overflow_simulated(s: SparkSession, d: str) -> DataFrame:
    """Share of 400 buckets that overflow, for every capacity and fill factor."""
    return overflow.overflow_simulated(s, [40, 80, 160, 320], FILLS, 400)


def overflow_repair(mode: str, s: SparkSession, d: str) -> DataFrame:
    """Buckets before and after: heavy ones are taken apart, and by resplit or sort a key's rows stay together."""
    _, b = hot(s, d)
    rows = overflow.repair_overflow(b, "o_orderkey", 8, 4000, mode, family="modular")
    keys = rows.groupBy("bucket", "o_orderkey").agg(F.count("*").alias("n"), F.count_distinct("part").alias("parts"), F.min("part").alias("part"))
    each = keys.groupBy("bucket").agg(F.sum("n").alias("n_rows"), (F.max("parts") == 1).alias("keys_whole"), F.greatest(F.max("parts"), F.count_distinct("part")).alias("__parts"))
    return each.select("bucket", "n_rows", "keys_whole", (F.col("__parts") > 1).alias("taken_apart"))


# ---- filters, with the modular family so that SQL can replay the bits


def early_orders(s: SparkSession, d: str) -> DataFrame:
    return t(s, d, "orders", "o_orderkey", "o_orderdate").where("o_orderdate < '1995-07-01'").select(F.col("o_orderkey").alias("k"))


def line_keys(s: SparkSession, d: str) -> DataFrame:
    return t(s, d, "lineitem", "l_orderkey").select(F.col("l_orderkey").alias("k"))


def filter_bits_orders(s: SparkSession, d: str) -> DataFrame:
    filt = bf.build_filter(early_orders(s, d), "k", MODULAR_BITS, (3,), "modular")
    return filt.select("word_id", F.bit_count("bits").cast("long").alias("bits_set"))


def filter_survivors(s: SparkSession, d: str) -> DataFrame:
    a, b = early_orders(s, d), line_keys(s, d)
    filt = bf.build_filter(a, "k", MODULAR_BITS, (3,), "modular")
    return bf.pass_through(b, a, "k", filt, MODULAR_BITS, (3,), "modular").select("n_rows", "survivors", "true_matches", "false_passes")


def filter_serial(s: SparkSession, d: str) -> DataFrame:
    """Survivors with one to eight serial filters that share one space."""
    a, b, out = early_orders(s, d), line_keys(s, d), None
    for j in range(1, 9):
        seeds = tuple(range(1, j + 1))
        rows = bf.apply_filter(b, "k", bf.build_filter(a, "k", 1 << 15, seeds, "modular"), 1 << 15, seeds, "modular")
        one = rows.agg(F.lit(j).alias("filters"), F.count("*").alias("survivors"))
        out = one if out is None else out.unionByName(one)
    return out


def shipped_keys(s: SparkSession, d: str) -> DataFrame:
    """Line items by their date, so that early orders without one of them are left over."""
    return t(s, d, "lineitem", "l_orderkey", "l_shipdate").where("l_shipdate >= '1995-04-01'").select(F.col("l_orderkey").alias("k"))


def sizes(number: int, name: str, a: DataFrame, b: DataFrame) -> DataFrame:
    return a.agg(F.count("*").alias("a_rows")).join(F.broadcast(b.agg(F.count("*").alias("b_rows")))).select(F.lit(number).alias(name), "a_rows", "b_rows")


def filter_two_way(s: SparkSession, d: str) -> DataFrame:
    """Rows of both operands after each round, a key hash of its own each time."""
    a, b = early_orders(s, d), shipped_keys(s, d)
    out = sizes(0, "round", a, b)
    for r in range(2):
        a, b = bf.filter_exchange(a, b, "k", 1, MODULAR_BITS, "modular", 3 + 2 * r)
        out = out.unionByName(sizes(r + 1, "round", a, b))
    return out


CASCADE = {"fanout": 4, "stages": 3, "bits": 1024}


def filter_cascade(s: SparkSession, d: str) -> DataFrame:
    """Rows of both operands after each stage of a split with filters."""
    found = bf.split_filtered(early_orders(s, d), shipped_keys(s, d), "k", family="modular", exchange=True, **CASCADE)
    return reduce(DataFrame.unionByName, [sizes(p + 1, "stage", x, y) for p, (x, y) in enumerate(found)])


def filter_on_projection(s: SparkSession, d: str) -> DataFrame:
    """A filter of half the texts clears rows of the other half from the search for duplicates, but removes hardly any."""
    number = F.conv(F.substring(F.md5("text"), 1, 12), 16, 10).cast("long")
    texts = t(s, d, "documents", "text").select(number.alias("k"), (number % 2).alias("half"))
    marks = bf.build_filter(texts.where("half = 0"), "k", 1 << 16, (3,), "modular")
    other = bf.apply_filter(texts.where("half = 1"), "k", marks, 1 << 16, (3,), "modular", keep="flag")
    return other.agg(F.count("*").alias("n_rows"), F.count_if(~F.col("may_match")).alias("cleared"), (F.count("*") - F.count_distinct("k")).alias("duplicates"))


def filter_selectivity(s: SparkSession, d: str) -> DataFrame:
    """Survivors of the line items by cut-off date of the orders that build the filter."""
    o, b, out = t(s, d, "orders", "o_orderkey", "o_orderdate"), line_keys(s, d), None
    for cutoff in ("1995-02-01", "1995-07-01", "1997-01-01", "2001-01-01"):
        a = o.where(F.col("o_orderdate") < cutoff).select(F.col("o_orderkey").alias("k"))
        filt = bf.build_filter(a, "k", 1 << 16, (3,), "modular")
        one = bf.pass_through(b, a, "k", filt, 1 << 16, (3,), "modular").select(F.lit(cutoff).alias("cutoff"), "survivors", "true_matches")
        out = one if out is None else out.unionByName(one)
    return out


# ---- surroundings


def interval_join_ship_order(s: SparkSession, d: str) -> DataFrame:
    """Line items under way (a week from shipping) in each month of orders."""
    day = lambda c: F.datediff(F.to_date(c), F.lit("1990-01-01")).cast("double")
    months = t(s, d, "orders", "o_orderdate").select(F.date_trunc("month", "o_orderdate").alias("m")).distinct()
    months = months.select(F.date_format("m", "yyyy-MM").alias("month"), day("m").alias("first"), (day("m") + 28).alias("last"))
    lines = t(s, d, "lineitem", "l_shipdate").select(day("l_shipdate").alias("sent"), (day("l_shipdate") + 7).alias("there"))
    return around.interval_join(lines, months, ("sent", "there"), ("first", "last"), 28.0).groupBy("month").agg(F.count("*").alias("n"))


def theta_join_prices(s: SparkSession, d: str) -> DataFrame:
    """Suppliers with more money than a part of their nation's number costs, by an inequality and nothing else."""
    a, b = t(s, d, "supplier", "s_suppkey", "s_acctbal"), t(s, d, "nation", "n_nationkey")
    return around.theta_join(a, b, F.col("s_acctbal") > F.col("n_nationkey") * 300).groupBy("n_nationkey").agg(F.count("*").alias("n"))


def rollup_lineitem(s: SparkSession, d: str) -> DataFrame:
    return t(s, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


def statistics_orders(s: SparkSession, d: str) -> DataFrame:
    """Exact percentiles, correlation and an estimate of distinct values with its error."""
    return t(s, d, "orders").groupBy("o_orderstatus").agg(
        F.round(F.percentile("o_totalprice", 0.5), 4).alias("median"),
        F.round(F.corr("o_totalprice", F.col("o_custkey").cast("double")), 6).alias("correlation"),
        F.round(F.stddev("o_totalprice"), 4).alias("spread"),
        (F.abs(F.approx_count_distinct("o_custkey", 0.02) - F.count_distinct("o_custkey")) <= 0.1 * F.count_distinct("o_custkey")).alias("near"),
    )


def union_by_name(s: SparkSession, d: str) -> DataFrame:
    """Operands with other columns: what is missing is null."""
    a, b = t(s, d, "customer", "c_custkey", "c_mktsegment").withColumnRenamed("c_custkey", "key"), t(s, d, "supplier", "s_suppkey", "s_nationkey").withColumnRenamed("s_suppkey", "key")
    return a.unionByName(b, allowMissingColumns=True)


def range_join_price_band(s: SparkSession, d: str) -> DataFrame:
    bands = s.range(10).select(F.col("id").alias("band"), (F.col("id") * 37 + 900).cast("double").alias("low"), (F.col("id") * 37 + 1000).cast("double").alias("high"))
    rows = around.range_join(t(s, d, "part", "p_partkey", "p_retailprice"), bands, "p_retailprice", "low", "high", 50.0)
    return rows.groupBy("band").agg(F.count("*").alias("n"))


def asof_events_orders(s: SparkSession, d: str) -> DataFrame:
    o = t(s, d, "orders").groupBy(F.col("o_custkey").alias("user_id"), F.col("o_orderdate").alias("ts")).agg(F.max("o_orderkey").alias("o_orderkey"))
    e = t(s, d, "events", "event_id", "user_id", "ts")
    return around.asof_join(e, o, "user_id", "ts", ["o_orderkey"]).select("event_id", "o_orderkey")


def grouping_lineitem(s: SparkSession, d: str) -> DataFrame:
    sets = [["l_returnflag", "l_linestatus"], ["l_returnflag"], []]
    return around.grouping_sets(t(s, d, "lineitem", "l_returnflag", "l_linestatus"), sets, {"n": F.count("*")})


def cube_lineitem(s: SparkSession, d: str) -> DataFrame:
    return t(s, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


def pivot_status_priority(s: SparkSession, d: str) -> DataFrame:
    rows = t(s, d, "orders", "o_orderpriority", "o_orderstatus").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).count()
    return rows.select("o_orderpriority", *[F.coalesce(c, F.lit(0)).alias(f"n_{c.lower()}") for c in ("F", "O", "P")])


def topk_orders(s: SparkSession, d: str) -> DataFrame:
    return around.top_k(t(s, d, "orders", "o_orderkey", "o_totalprice"), [F.desc("o_totalprice"), F.asc("o_orderkey")], 10)


def topk_per_customer(s: SparkSession, d: str) -> DataFrame:
    return around.top_k_per_group(t(s, d, "orders", "o_custkey", "o_orderkey", "o_totalprice"), ["o_custkey"], [F.desc("o_totalprice"), F.asc("o_orderkey")], 2)


# ---- registration


def _methods(name: str, f, methods) -> dict[str, Query]:
    return {f"{name}__{m}": partial(f, m) for m in methods}


def queries() -> dict[str, Query]:
    q: dict[str, Query] = {}
    smf = (*ALL, "smf")
    variants = (*VARIANTS, "auto")
    for name, f, methods in (
        ("join_orders_lineitem", join_orders_lineitem, (*smf, *variants)),
        ("join_rows_orders_lineitem", join_rows_orders_lineitem, smf),
        ("join_two_keys", join_two_keys, ALL),
        ("join_customer_orders_uneven", join_customer_orders_uneven, ALL),
        ("join_even_orders_firstline", join_even_orders_firstline, (*smf, *variants)),
        ("join_uneven_lineitem", join_uneven_lineitem, (*smf, *variants)),
        ("join_documents_labels", join_documents_labels, ALL),
        ("join_null_keys", join_null_keys, ALL),
        ("join_null_safe", join_null_safe, ("nl", "sm", "ph")),
        ("join_empty_side", join_empty_side, ALL),
        ("join_hot_key", join_hot_key, ("sm", "ph", "salted")),
        ("project_order_custkeys", project_order_custkeys, ("nl", "sm", "ph")),
        ("project_part_brand_type", project_part_brand_type, ("nl", "sm", "ph")),
        ("project_document_text", project_document_text, ("sm", "ph")),
        ("divide_customers_all_priorities", partial(divide_customers, "all"), (*ALL, "by_divisor")),
        ("divide_empty_divisor", partial(divide_customers, "empty_divisor"), ALL),
        ("divide_duplicate_divisor", partial(divide_customers, "duplicate_divisor"), ALL),
        ("divide_suppliers_small_part_set", divide_suppliers, ALL),
        ("divide_users_all_event_types", divide_users, ALL),
        ("agg_lineitem_flags", agg_lineitem_flags, ("nl", "sm", "ph")),
        ("agg_orders_by_customer", agg_orders_by_customer, ("nl", "sm", "ph")),
        ("agg_events_user_type", agg_events_user_type, ("nl", "sm", "ph")),
        ("agg_distinct_suppliers", agg_distinct_suppliers, ("nl", "sm", "ph")),
    ):
        q |= _methods(name, f, methods)
    for op in ("union", "intersect", "difference", "difference_back"):
        q |= _methods(f"{op}_urgent_low", partial(urgent_low, op), ALL)
    for op in ("union", "intersect", "difference"):
        q |= _methods(f"setop_null_rows_{op}", partial(null_rows, op), ALL)
        q |= _methods(f"setop_multi_column_{op}", partial(multi_column, op), ALL)
        q[f"{op}_all_urgent_low"] = partial(bags, op)
    for how, methods in (("left_semi", ALL), ("left_anti", ALL), ("left", ALL), ("right", ("sm", "ph", "phf")), ("full", ("sm", "ph"))):
        q |= _methods(f"{how}_customer_orders", partial(kinds, how), methods)
    q |= {f"estimate_groups_{how}": partial(estimate_groups, how) for how in ("upper", "hll", "sample")}
    q |= {f"split_staged_lineitem_7_f{f}": partial(split_staged_lineitem, f) for f in (3, 5)}
    q |= {f"overflow_repair_{m}": partial(overflow_repair, m) for m in ("resplit", "multipass", "sort")}
    for f in (
        split_mod3_orders, split_mod3_join, overflow_orders_modular, overflow_simulated, filter_bits_orders, filter_survivors, filter_serial, filter_two_way,
        interval_join_ship_order, theta_join_prices, rollup_lineitem, statistics_orders, union_by_name, filter_cascade, filter_on_projection, filter_selectivity, range_join_price_band, asof_events_orders, grouping_lineitem, cube_lineitem,
        pivot_status_priority, topk_orders, topk_per_customer,
    ):
        q[f.__name__] = f
    return q | figures.queries() | samples.queries() | replays.queries()


WORDS = {"union": "UNION", "intersect": "INTERSECT", "difference": "EXCEPT"}


def modular(k: str, seed: int, bits: int) -> str:
    """The modular function of a seed in SQL."""
    a, b = modular_coefficients(seed)
    return f"(({k} * {a} + {b}) % {bits})"


def _filters_sql() -> dict[str, str]:
    early, shipped = "SELECT o_orderkey AS k FROM orders WHERE o_orderdate < TIMESTAMP '1995-07-01'", "SELECT l_orderkey AS k FROM lineitem WHERE l_shipdate >= TIMESTAMP '1995-04-01'"
    serial = []
    for j in range(1, 9):
        each = (1 << 15) // j
        passes = " AND ".join(f"{modular('l_orderkey', x, each)} IN (SELECT {modular('k', x, each)} FROM ({early}))" for x in range(1, j + 1))
        serial.append(f"SELECT {j} AS filters, count(*) AS survivors FROM lineitem WHERE {passes}")

    def chain(steps: list[tuple[Callable[[str], str], Callable[[str], str]]], name: str, first: int) -> str:
        """Counts after each step; a step thins b by a's cells, then a by b's."""
        parts_, counts = [f"a0 AS ({early}), b0 AS ({shipped})"], []
        for n, (one, two) in enumerate(steps, 1):
            parts_.append(f"b{n} AS (SELECT k FROM b{n - 1} WHERE {one('k')} IN (SELECT {one('k')} FROM a{n - 1}))")
            parts_.append(f"a{n} AS (SELECT k FROM a{n - 1} WHERE {two('k')} IN (SELECT {two('k')} FROM b{n}))")
        for n in range(first, len(steps) + 1):
            counts.append(f"SELECT {n} AS {name}, (SELECT count(*) FROM a{n}) AS a_rows, (SELECT count(*) FROM b{n}) AS b_rows")
        return f"WITH {', '.join(parts_)} {' UNION ALL '.join(counts)}"

    rounds = [(partial(modular, seed=3 + 2 * r, bits=MODULAR_BITS), partial(modular, seed=4 + 2 * r, bits=MODULAR_BITS)) for r in range(2)]
    cell = lambda p, seed: lambda k: f"(({k} % {CASCADE['fanout'] ** p}) * {CASCADE['bits']} + {modular(k, seed, CASCADE['bits'])})"
    stages = [(cell(p, 100 + 2 * p), cell(p, 101 + 2 * p)) for p in range(CASCADE["stages"])]
    number = "CAST('0x' || substr(md5(text), 1, 12) AS BIGINT)"
    seen = f"SELECT {modular('k', 3, 65536)} FROM n WHERE k % 2 = 0"
    return {
        "filter_serial": " UNION ALL ".join(serial),
        "filter_two_way": chain(rounds, "round", 0),
        "filter_cascade": chain(stages, "stage", 1),
        "filter_on_projection": f"WITH n AS (SELECT {number} AS k FROM documents) SELECT count(*) AS n_rows, count(*) FILTER ({modular('k', 3, 65536)} NOT IN ({seen})) AS cleared, count(*) - count(DISTINCT k) AS duplicates FROM n WHERE k % 2 = 1",
    }


def _overflow_sql(hot_lines: str) -> dict[str, str]:
    draws = " UNION ALL ".join(
        f"SELECT {c} AS capacity, {f!r}e0 AS fill, CAST('0x' || substr(md5('{c}:{f}:' || CAST(id AS VARCHAR)), 1, 8) AS BIGINT) % 400 AS bucket FROM range({round(c * f * 400)}) r(id)" for c in (40, 80, 160, 320) for f in FILLS
    )
    out = {"overflow_simulated": f"SELECT capacity, fill, 100.0e0 * count(*) FILTER (n > capacity) / 400 AS pct FROM (SELECT capacity, fill, bucket, count(*) AS n FROM ({draws}) GROUP BY 1, 2, 3) GROUP BY 1, 2"}
    part = {"resplit": modular("o_orderkey", 1, 8), "sort": "0", "multipass": "part"}
    for mode in ("resplit", "sort", "multipass"):
        lines = f"SELECT o_orderkey, o_orderkey % 8 AS bucket, CAST('0x' || substr(md5(CAST(o_orderkey AS VARCHAR) || '|' || CAST(CAST(l_quantity AS BIGINT) AS VARCHAR)), 1, 8) AS BIGINT) % 8 AS part FROM {hot_lines}"
        heavy = "(SELECT bucket FROM l GROUP BY 1 HAVING count(*) > 4000)"
        keys = f"SELECT bucket, o_orderkey, count(*) AS n, count(DISTINCT p) AS parts, min(p) AS low FROM (SELECT *, CASE WHEN bucket IN {heavy} THEN {part[mode]} ELSE 0 END AS p FROM l) GROUP BY 1, 2"
        out[f"overflow_repair_{mode}"] = f"WITH l AS ({lines}) SELECT CAST(bucket AS INTEGER) AS bucket, CAST(sum(n) AS BIGINT) AS n_rows, max(parts) = 1 AS keys_whole, greatest(max(parts), count(DISTINCT low)) > 1 AS taken_apart FROM ({keys}) GROUP BY 1"
    return out


def oracle_sql() -> dict[str, str]:
    tenth = "(l_orderkey * 7 + l_partkey * 3) % 10"
    cents = lambda c: f"CAST(sum(CAST({c} AS DECIMAL(18,2))) AS DOUBLE)"
    early = "(SELECT o_orderkey AS k FROM orders WHERE o_orderdate < TIMESTAMP '1995-07-01')"
    urgent = "SELECT o_custkey FROM orders WHERE o_orderpriority = '1-URGENT'"
    low = "SELECT o_custkey FROM orders WHERE o_orderpriority = '5-LOW'"
    dated = lambda when: f"SELECT nullif(o_custkey % 40, 0) AS a, nullif(o_orderstatus, 'F') AS b FROM orders WHERE o_orderdate {when} TIMESTAMP '1998-01-01'"
    since = f"SELECT * FROM ({dated('>=')}) WHERE a IS NULL OR a % 3 <> 0"
    returned, other = (f"SELECT l_partkey, l_suppkey FROM lineitem WHERE l_returnflag {x} 'R'" for x in ("=", "<>"))
    rich = "(SELECT c_custkey FROM customer WHERE c_acctbal > 5000)"
    rush = "(SELECT o_custkey, o_orderkey FROM orders WHERE o_orderpriority = '1-URGENT')"
    hot_lines = "(SELECT CASE WHEN l_linenumber % 2 = 0 THEN 0 ELSE l_orderkey END AS o_orderkey, l_quantity FROM lineitem)"
    quotient = "SELECT o_custkey FROM orders GROUP BY o_custkey HAVING count(DISTINCT o_orderpriority) = (SELECT count(DISTINCT o_orderpriority) FROM orders)"
    bit = lambda k, bits: f"(({k} * 91 + 15) % {bits})"  # noqa: E731  modular function of seed 3
    base = {
        "join_orders_lineitem": f"SELECT o_orderpriority, count(*) AS n, {cents('l_extendedprice')} AS revenue FROM orders JOIN lineitem ON o_orderkey = l_orderkey WHERE o_orderdate < TIMESTAMP '1995-07-01' GROUP BY 1",
        "join_rows_orders_lineitem": "SELECT o_orderkey, o_orderstatus, l_partkey, l_suppkey, l_linenumber FROM orders JOIN lineitem ON o_orderkey = l_orderkey",
        "join_null_safe": "SELECT a.k, count(*) AS n FROM (SELECT DISTINCT nullif(c_custkey % 5, 0) AS k FROM customer) a JOIN (SELECT nullif(o_custkey % 7, 0) AS k FROM orders) b ON a.k IS NOT DISTINCT FROM b.k GROUP BY 1",
        "join_two_keys": "SELECT b.l_suppkey, count(*) AS pairs FROM lineitem a JOIN lineitem b ON a.l_partkey = b.l_partkey AND a.l_suppkey = b.l_suppkey WHERE a.l_orderkey <> b.l_orderkey GROUP BY 1",
        "join_customer_orders_uneven": "SELECT c_mktsegment, count(*) AS n FROM customer JOIN orders ON c_custkey = o_custkey GROUP BY 1",
        "join_even_orders_firstline": "SELECT o_orderstatus, count(*) AS n, CAST(sum(l_partkey) AS BIGINT) AS parts FROM orders JOIN (SELECT l_orderkey, l_partkey FROM lineitem QUALIFY row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey) = 1) ON o_orderkey = l_orderkey GROUP BY 1",
        "join_uneven_lineitem": f"SELECT a.l_orderkey % 10 AS digit, count(*) AS n, CAST(sum(a.l_partkey) AS BIGINT) AS parts FROM (SELECT * FROM lineitem WHERE {tenth} = 0) a JOIN (SELECT * FROM lineitem WHERE {tenth} <> 0) b ON a.l_orderkey = b.l_orderkey GROUP BY 1",
        "join_documents_labels": "SELECT lang, quality, count(*) AS n, CAST(sum(length(text)) AS BIGINT) AS chars FROM labels JOIN documents USING (doc_id) GROUP BY 1, 2",
        "join_null_keys": "SELECT k, count(*) AS n FROM (SELECT DISTINCT nullif(c_custkey % 5, 0) AS k FROM customer) JOIN (SELECT nullif(o_custkey % 7, 0) AS k FROM orders) USING (k) GROUP BY 1",
        "join_empty_side": "SELECT c_custkey, count(*) AS n FROM customer JOIN orders ON c_custkey = o_custkey WHERE c_custkey < 0 GROUP BY 1",
        "join_hot_key": f"SELECT o_orderstatus, count(*) AS n, {cents('l_quantity')} AS quantity FROM orders JOIN {hot_lines} USING (o_orderkey) GROUP BY 1",
        "project_order_custkeys": "SELECT DISTINCT o_custkey FROM orders",
        "project_part_brand_type": "SELECT DISTINCT p_brand, p_type FROM part",
        "project_document_text": "SELECT DISTINCT md5(text) AS text_md5 FROM documents",
        "divide_customers_all_priorities": quotient,
        "divide_duplicate_divisor": quotient,
        "divide_empty_divisor": "SELECT DISTINCT o_custkey FROM orders",
        "divide_suppliers_small_part_set": "WITH p AS (SELECT p_partkey FROM part WHERE p_size = 50 AND p_brand = 'Brand#1') SELECT DISTINCT l_suppkey FROM lineitem l WHERE NOT EXISTS (SELECT 1 FROM p WHERE NOT EXISTS (SELECT 1 FROM lineitem x WHERE x.l_suppkey = l.l_suppkey AND x.l_partkey = p.p_partkey))",
        "divide_users_all_event_types": "SELECT user_id FROM events GROUP BY user_id HAVING count(DISTINCT event_type) = (SELECT count(DISTINCT event_type) FROM events)",
        "agg_lineitem_flags": f"SELECT l_returnflag, l_linestatus, count(*) AS n, {cents('l_quantity')} AS quantity, {cents('l_extendedprice')} AS price FROM lineitem GROUP BY 1, 2",
        "agg_orders_by_customer": f"SELECT o_custkey, count(*) AS n, {cents('o_totalprice')} AS spent FROM orders GROUP BY 1",
        "agg_events_user_type": "SELECT user_id, event_type, count(*) AS n, max(value) AS most FROM events GROUP BY 1, 2",
        "agg_distinct_suppliers": "SELECT l_partkey, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1",
        "union_urgent_low": f"{urgent} UNION {low}",
        "intersect_urgent_low": f"{urgent} INTERSECT {low}",
        "difference_urgent_low": f"{urgent} EXCEPT {low}",
        "difference_back_urgent_low": f"{low} EXCEPT {urgent}",
        **{f"setop_null_rows_{op}": f"{dated('<')} {word} {since}" for op, word in WORDS.items()},
        **{f"setop_multi_column_{op}": f"{returned} {word} {other}" for op, word in WORDS.items()},
        "left_semi_customer_orders": f"SELECT c_custkey FROM {rich} WHERE c_custkey IN (SELECT o_custkey FROM {rush})",
        "left_anti_customer_orders": f"SELECT c_custkey FROM {rich} WHERE c_custkey NOT IN (SELECT o_custkey FROM {rush})",
        "left_customer_orders": f"SELECT c_custkey, count(o_orderkey) AS n FROM {rich} LEFT JOIN {rush} ON c_custkey = o_custkey GROUP BY 1",
        "right_customer_orders": f"SELECT o_custkey AS c_custkey, count(o_orderkey) AS n FROM {rich} RIGHT JOIN {rush} ON c_custkey = o_custkey GROUP BY 1",
        "full_customer_orders": f"SELECT coalesce(c_custkey, o_custkey) AS c_custkey, count(o_orderkey) AS n FROM {rich} FULL JOIN {rush} ON c_custkey = o_custkey GROUP BY 1",
    }
    out = {name: base[name.split("__")[0]] for name in queries() if name.split("__")[0] in base}
    out |= {
        "union_all_urgent_low": f"{urgent} UNION ALL {low}",
        "intersect_all_urgent_low": f"{urgent} INTERSECT ALL {low}",
        "difference_all_urgent_low": f"{urgent} EXCEPT ALL {low}",
        "estimate_groups_upper": "SELECT count(*) AS est_groups, count(*) AS upper_bound FROM lineitem",
        "estimate_groups_hll": "SELECT count(DISTINCT (l_partkey, l_suppkey)) AS exact, count(*) AS upper_bound, true AS near FROM lineitem",
        "estimate_groups_sample": "SELECT CAST(floor(count(DISTINCT (l_partkey, l_suppkey)) FILTER (CAST('0x' || substr(md5(concat_ws('|', l_partkey, l_suppkey)), 1, 8) AS BIGINT) % 10000 < 1000) / 0.1) AS BIGINT) AS est_groups, count(*) AS upper_bound FROM lineitem",
        "split_mod3_orders": "SELECT CAST(o_custkey % 3 AS INTEGER) AS bucket, count(*) AS n FROM orders GROUP BY 1",
        "split_mod3_join": "SELECT CAST(c_custkey % 3 AS INTEGER) AS bucket, count(*) AS n FROM customer JOIN orders ON c_custkey = o_custkey GROUP BY 1",
        "split_staged_lineitem_7_f3": "SELECT CAST(l_orderkey % 7 AS INTEGER) AS bucket, CAST(CASE WHEN l_orderkey % 7 < 1 THEN 1 ELSE 2 END AS INTEGER) AS depth, count(*) AS n FROM lineitem GROUP BY 1, 2",
        "split_staged_lineitem_7_f5": "SELECT CAST(l_orderkey % 7 AS INTEGER) AS bucket, CAST(CASE WHEN l_orderkey % 7 < 4 THEN 1 ELSE 2 END AS INTEGER) AS depth, count(*) AS n FROM lineitem GROUP BY 1, 2",
        "overflow_orders_modular": "SELECT 240 AS capacity, count(*) AS buckets, count(*) FILTER (n > 240) AS overflowing, round(100.0 * count(*) FILTER (n > 240) / count(*), 3) AS pct FROM (SELECT o_custkey % 64 AS b, count(*) AS n FROM orders GROUP BY 1)",
        "filter_bits_orders": f"SELECT {bit('k', MODULAR_BITS)} // 32 AS word_id, count(DISTINCT {bit('k', MODULAR_BITS)}) AS bits_set FROM {early} GROUP BY 1",
        "filter_survivors": f"WITH f AS (SELECT DISTINCT {bit('k', MODULAR_BITS)} AS b FROM {early}), l AS (SELECT {bit('l_orderkey', MODULAR_BITS)} IN (SELECT b FROM f) AS ok, l_orderkey IN (SELECT k FROM {early}) AS hit FROM lineitem) SELECT count(*) AS n_rows, count(*) FILTER (ok) AS survivors, count(*) FILTER (hit) AS true_matches, count(*) FILTER (ok) - count(*) FILTER (hit) AS false_passes FROM l",
        "range_join_price_band": "SELECT band, count(*) AS n FROM part JOIN (SELECT i AS band, i * 37 + 900 AS low, i * 37 + 1000 AS high FROM range(10) r(i)) ON p_retailprice >= low AND p_retailprice < high GROUP BY 1",
        "asof_events_orders": "WITH o AS (SELECT o_custkey, o_orderdate, max(o_orderkey) AS o_orderkey FROM orders GROUP BY 1, 2) SELECT event_id, o_orderkey FROM events ASOF LEFT JOIN o ON user_id = o_custkey AND ts >= o_orderdate",
        "grouping_lineitem": "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())",
        "interval_join_ship_order": "SELECT strftime(m, '%Y-%m') AS month, count(*) AS n FROM (SELECT DISTINCT date_trunc('month', o_orderdate) AS m FROM orders) JOIN lineitem ON CAST(l_shipdate AS DATE) < CAST(m AS DATE) + 28 AND CAST(m AS DATE) < CAST(l_shipdate AS DATE) + 7 GROUP BY 1",
        "theta_join_prices": "SELECT n_nationkey, count(*) AS n FROM supplier JOIN nation ON s_acctbal > n_nationkey * 300 GROUP BY 1",
        "rollup_lineitem": "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)",
        "statistics_orders": "SELECT o_orderstatus, round(quantile_cont(o_totalprice, 0.5), 4) AS median, round(corr(o_totalprice, o_custkey), 6) AS correlation, round(stddev_samp(o_totalprice), 4) AS spread, true AS near FROM orders GROUP BY 1",
        "union_by_name": "SELECT c_custkey AS key, c_mktsegment, CAST(NULL AS INTEGER) AS s_nationkey FROM customer UNION ALL SELECT s_suppkey, NULL, s_nationkey FROM supplier",
        "cube_lineitem": "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)",
        "pivot_status_priority": "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS n_f, count(*) FILTER (o_orderstatus = 'O') AS n_o, count(*) FILTER (o_orderstatus = 'P') AS n_p FROM orders GROUP BY 1",
        "topk_orders": "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10",
        "topk_per_customer": "SELECT o_custkey, o_orderkey, o_totalprice FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) <= 2",
    }
    out |= _filters_sql() | _overflow_sql(hot_lines)
    cutoffs = " UNION ALL ".join(
        f"SELECT '{c}' AS cutoff, (SELECT count(*) FROM lineitem WHERE {bit('l_orderkey', 65536)} IN (SELECT {bit('o_orderkey', 65536)} FROM orders WHERE o_orderdate < TIMESTAMP '{c}')) AS survivors, (SELECT count(*) FROM lineitem WHERE l_orderkey IN (SELECT o_orderkey FROM orders WHERE o_orderdate < TIMESTAMP '{c}')) AS true_matches"
        for c in ("1995-02-01", "1995-07-01", "1997-01-01", "2001-01-01")
    )
    return out | {"filter_selectivity": cutoffs} | figures.oracle_sql() | samples.oracle_sql() | replays.oracle_sql()
