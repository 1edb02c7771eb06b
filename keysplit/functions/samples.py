"""Windows, scalar functions and user functions over the given tables."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..sources.tables import read_table


def window_functions(spark: SparkSession, d: str) -> DataFrame:
    o = read_table(spark, d, "orders").select("o_custkey", "o_orderkey", "o_orderpriority")
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    return o.select(
        "o_orderkey",
        F.row_number().over(w).cast("long").alias("place"),
        F.lag("o_orderkey").over(w).alias("before"),
        F.lead("o_orderkey").over(w).alias("after"),
        F.sum("o_orderkey").over(w.rowsBetween(-2, 0)).cast("long").alias("sliding"),
        F.count("*").over(w.rangeBetween(-1000, 0)).alias("near"),
        F.dense_rank().over(Window.partitionBy("o_custkey").orderBy("o_orderpriority")).cast("long").alias("rank"),
        F.ntile(4).over(w).cast("long").alias("quarter"),
    )


def string_functions(spark: SparkSession, d: str) -> DataFrame:
    p = read_table(spark, d, "part")
    return p.select(
        "p_partkey",
        F.upper("p_name").alias("up"),
        F.substring("p_brand", 1, 5).alias("head"),
        F.concat_ws("-", "p_brand", "p_type").alias("both"),
        F.regexp_replace("p_brand", "[0-9]+", "N").alias("bare"),
        F.length(F.trim("p_name")).cast("long").alias("size"),
        F.levenshtein("p_brand", "p_type").cast("long").alias("apart"),
    )


def date_functions(spark: SparkSession, d: str) -> DataFrame:
    o = read_table(spark, d, "orders")
    at = F.col("o_orderdate")
    return o.select(
        "o_orderkey",
        F.year(at).cast("long").alias("y"),
        F.quarter(at).cast("long").alias("q"),
        F.date_format(F.trunc(at, "month"), "yyyy-MM-dd").alias("month"),
        F.datediff(F.lit("2005-01-01").cast("date"), at.cast("date")).cast("long").alias("days"),
        F.date_format(F.add_months(at.cast("date"), 1), "yyyy-MM").alias("next"),
    )


def math_functions(spark: SparkSession, d: str) -> DataFrame:
    c = read_table(spark, d, "customer")
    return c.select(
        "c_custkey",
        F.pmod("c_custkey", F.lit(7)).cast("long").alias("m"),
        F.col("c_custkey").bitwiseXOR(F.lit(5)).cast("long").alias("x"),
        F.floor(F.col("c_acctbal") / 100).cast("long").alias("f"),
        F.round(F.sqrt(F.abs("c_acctbal")), 4).alias("r"),
        F.signum("c_acctbal").cast("long").alias("s"),
    )


def array_map_functions(spark: SparkSession, d: str) -> DataFrame:
    o = read_table(spark, d, "orders").groupBy("o_custkey").agg(F.array_sort(F.collect_set("o_orderpriority")).alias("held"), F.collect_list("o_orderkey").alias("keys"))
    even = F.filter("keys", lambda k: k % 2 == 0)
    return o.select(
        "o_custkey",
        F.size("held").cast("long").alias("kinds"),
        F.array_join("held", "|").alias("text"),
        F.size(even).cast("long").alias("even"),
        F.aggregate("keys", F.lit(0).cast("long"), lambda a, k: a + k).alias("total"),
        F.element_at(F.map_from_arrays(F.col("held"), F.col("held")), F.col("held")[0]).alias("first"),
    )


def json_functions(spark: SparkSession, d: str) -> DataFrame:
    e = read_table(spark, d, "events")
    return e.groupBy(F.from_json("props", "k int")["k"].cast("long").alias("k")).agg(F.count("*").alias("n"), F.max(F.get_json_object("props", "$.k").cast("long")).alias("most"))


def udf_scalar(spark: SparkSession, d: str) -> DataFrame:
    half = F.udf(lambda k: k // 2, "long", useArrow=True)
    return read_table(spark, d, "orders").select("o_orderkey", half("o_orderkey").alias("half"))


def udf_pandas(spark: SparkSession, d: str) -> DataFrame:
    @F.pandas_udf("long")
    def third(k: pd.Series) -> pd.Series:
        return k // 3

    return read_table(spark, d, "orders").select("o_orderkey", third("o_orderkey").alias("third"))


def udf_grouped(spark: SparkSession, d: str) -> DataFrame:
    def spread(group: pd.DataFrame) -> pd.DataFrame:
        k = group["o_orderkey"]
        return pd.DataFrame({"o_custkey": [group["o_custkey"].iloc[0]], "spread": [int(k.max() - k.min())]})

    return read_table(spark, d, "orders").select("o_custkey", "o_orderkey").groupBy("o_custkey").applyInPandas(spread, "o_custkey long, spread long")


def udf_table(spark: SparkSession, d: str) -> DataFrame:
    @F.udtf(returnType="c_custkey long, digit int")
    class Digits:
        def eval(self, key: int):
            for c in str(key):
                yield key, int(c)

    return read_table(spark, d, "customer").select("c_custkey").lateralJoin(Digits(F.col("c_custkey").outer()).select(F.col("digit"))).groupBy("digit").agg(F.count("*").alias("n"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (window_functions, string_functions, date_functions, math_functions, array_map_functions, json_functions, udf_scalar, udf_pandas, udf_grouped, udf_table)}


def oracle_sql() -> dict[str, str]:
    w = "OVER (PARTITION BY o_custkey ORDER BY o_orderkey"
    return {
        "window_functions": f"SELECT o_orderkey, row_number() {w}) AS place, lag(o_orderkey) {w}) AS before, lead(o_orderkey) {w}) AS after, CAST(sum(o_orderkey) {w} ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS sliding, count(*) {w} RANGE BETWEEN 1000 PRECEDING AND CURRENT ROW) AS near, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS rank, ntile(4) {w}) AS quarter FROM orders",
        "string_functions": "SELECT p_partkey, upper(p_name) AS up, substr(p_brand, 1, 5) AS head, concat_ws('-', p_brand, p_type) AS both, regexp_replace(p_brand, '[0-9]+', 'N', 'g') AS bare, length(trim(p_name)) AS size, levenshtein(p_brand, p_type) AS apart FROM part",
        "date_functions": "SELECT o_orderkey, year(o_orderdate) AS y, quarter(o_orderdate) AS q, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month, date_diff('day', CAST(o_orderdate AS DATE), DATE '2005-01-01') AS days, strftime(CAST(o_orderdate AS DATE) + INTERVAL 1 MONTH, '%Y-%m') AS next FROM orders",
        "math_functions": "SELECT c_custkey, c_custkey % 7 AS m, xor(c_custkey, 5) AS x, CAST(floor(c_acctbal / 100) AS BIGINT) AS f, round(sqrt(abs(c_acctbal)), 4) AS r, CAST(sign(c_acctbal) AS BIGINT) AS s FROM customer",
        "array_map_functions": "SELECT o_custkey, count(DISTINCT o_orderpriority) AS kinds, string_agg(DISTINCT o_orderpriority, '|' ORDER BY o_orderpriority) AS text, count(*) FILTER (o_orderkey % 2 = 0) AS even, CAST(sum(o_orderkey) AS BIGINT) AS total, min(o_orderpriority) AS first FROM orders GROUP BY 1",
        "json_functions": "SELECT CAST(json_extract(props, '$.k') AS BIGINT) AS k, count(*) AS n, max(CAST(json_extract(props, '$.k') AS BIGINT)) AS most FROM events GROUP BY 1",
        "udf_scalar": "SELECT o_orderkey, o_orderkey // 2 AS half FROM orders",
        "udf_pandas": "SELECT o_orderkey, o_orderkey // 3 AS third FROM orders",
        "udf_grouped": "SELECT o_custkey, max(o_orderkey) - min(o_orderkey) AS spread FROM orders GROUP BY 1",
        "udf_table": "SELECT CAST(digit AS INTEGER) AS digit, count(*) AS n FROM (SELECT unnest(string_split(CAST(c_custkey AS VARCHAR), '')) AS digit FROM customer) GROUP BY 1",
    }
