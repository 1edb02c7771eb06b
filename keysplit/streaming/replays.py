"""Streams over the events files, run until all files are read; their answers equal the batch ones."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.written import shared_folder
from ..sources.tables import read_stream, read_table
from . import operators as st

DELAY = "3650 days"  # nothing in the files is late


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    schema = read_table(spark, sf_dir, "events").schema
    return read_stream(spark, f"{sf_dir}/events*.parquet", schema).withColumn("ts", F.col("ts").cast("timestamp"))


def drained(stream: DataFrame, mode: str) -> DataFrame:
    """The rows of a stream that has read every file there is, from files in the shared folder: a complete answer replaces the one before, others add up.

    A batch that runs twice writes the same files.
    """
    spark, path = stream.sparkSession, f"{shared_folder(stream.sparkSession)}/keysplit-{uuid.uuid4().hex}"

    def sink(rows: DataFrame, number: int) -> None:
        rows.write.mode("overwrite").parquet(f"{path}/rows/batch={0 if mode == 'complete' else number}")

    spark.createDataFrame([], stream.schema).write.parquet(f"{path}/rows/batch=-1")
    query = stream.writeStream.foreachBatch(sink).option("checkpointLocation", f"{path}/state").outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{path}/rows").select(*stream.columns)


def stream_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = st.stream_aggregate(events(spark, sf_dir), "ts", DELAY, ["event_type"], {"n": F.count("*")}, size="1 day")
    return drained(rows, "complete").select(F.date_format("start", "yyyy-MM-dd").alias("day"), "event_type", "n")


def stream_dedupe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return drained(st.stream_project(events(spark, sf_dir), ["user_id", "event_type"], "ts", DELAY).select("user_id", "event_type"), "append")


def stream_static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    buyers = read_table(spark, sf_dir, "customer").where("c_acctbal > 0").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    joined = st.stream_join_static(events(spark, sf_dir), buyers, "user_id", bits=1 << 14).select("event_id", "c_mktsegment")
    return drained(joined, "append").groupBy("c_mktsegment").agg(F.count("*").alias("n"))


def stream_stateful(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = drained(st.stream_running(events(spark, sf_dir), "user_id", "value"), "update")
    return rows.groupBy("user_id").agg(F.max("n").alias("n"))


def stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Windows of two days, one every day."""
    rows = st.stream_aggregate(events(spark, sf_dir), "ts", DELAY, ["event_type"], {"n": F.count("*")}, "sliding", "2 days", "1 day")
    return drained(rows, "complete").select(F.date_format("start", "yyyy-MM-dd").alias("day"), "event_type", "n")


def stream_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of a user with less than ten days between them."""
    rows = st.stream_aggregate(events(spark, sf_dir), "ts", DELAY, ["user_id"], {"n": F.count("*")}, "session", "10 days")
    return drained(rows, "complete").groupBy("user_id", "n").agg(F.count("*").alias("sessions"))


def stream_stream_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Views of a user, each with the purchases of the day that follows."""
    e = events(spark, sf_dir)
    kinds = sorted(r[0] for r in read_table(spark, sf_dir, "events").select("event_type").distinct().collect())[:2]  # five kinds at any size
    a, b = e.where(F.col("event_type") == kinds[0]).select("user_id", F.col("ts").alias("seen")), e.where(F.col("event_type") == kinds[1]).select("user_id", F.col("ts").alias("done"))
    return drained(st.stream_join(a, b, "user_id", "seen", "done", "1 day", DELAY), "append").groupBy("user_id").agg(F.count("*").alias("n"))


def stream_per_batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of users without money: an anti join on each batch by itself."""
    path = f"{shared_folder(spark)}/keysplit-{uuid.uuid4().hex}"
    rich = read_table(spark, sf_dir, "customer").where("c_acctbal > 0").select(F.col("c_custkey").alias("user_id"))
    rows = events(spark, sf_dir).select("event_id", "user_id")
    sink = lambda found, number: found.write.mode("overwrite").parquet(f"{path}/rows/batch={number}")
    st.per_batch(rows, rich, "user_id", sink).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(rows.schema).parquet(f"{path}/rows").select("event_id", "user_id")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (stream_tumbling, stream_sliding, stream_sessions, stream_dedupe, stream_static_join, stream_stream_join, stream_per_batch, stream_stateful)}


def oracle_sql() -> dict[str, str]:
    kind = lambda n: f"(SELECT event_type FROM events GROUP BY 1 ORDER BY 1 LIMIT 1 OFFSET {n})"
    return {
        "stream_sliding": "SELECT strftime(CAST(ts AS DATE) - i, '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events, (SELECT CAST(x AS INTEGER) AS i FROM range(2) r(x)) GROUP BY 1, 2",
        "stream_sessions": "WITH s AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 10 DAY THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), g AS (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM s), c AS (SELECT user_id, k, count(*) AS n FROM g GROUP BY 1, 2) SELECT user_id, n, count(*) AS sessions FROM c GROUP BY 1, 2",
        "stream_stream_join": f"SELECT a.user_id, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 DAY WHERE a.event_type = {kind(0)} AND b.event_type = {kind(1)} GROUP BY 1",
        "stream_per_batch": "SELECT event_id, user_id FROM events WHERE user_id NOT IN (SELECT c_custkey FROM customer WHERE c_acctbal > 0)",
        "stream_tumbling": "SELECT strftime(ts, '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2",
        "stream_dedupe": "SELECT DISTINCT user_id, event_type FROM events",
        "stream_static_join": "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey WHERE c_acctbal > 0 GROUP BY 1",
        "stream_stateful": "SELECT user_id, count(*) AS n FROM events GROUP BY 1",
    }
