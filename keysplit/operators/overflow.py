"""Uneven buckets: how many exceed a capacity, and what to do about them."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.keys import On, bucket_of, encoded_keys, key_pairs
from .split import bucket_histogram, split


def overflow_report(df: DataFrame, capacity: int, bucket: str = "bucket") -> DataFrame:
    """One row (capacity, buckets, overflowing, pct) of split rows; empty buckets are not seen."""
    counts = bucket_histogram(df, bucket)
    return counts.agg(
        F.lit(capacity).alias("capacity"),
        F.count("*").alias("buckets"),
        F.count_if(F.col("n") > capacity).alias("overflowing"),
        (100.0 * F.count_if(F.col("n") > capacity) / F.count("*")).alias("pct"),
    )


def overflow_simulated(spark: SparkSession, capacities: Sequence[int], fills: Sequence[float], buckets: int = 1000) -> DataFrame:
    """(capacity, fill, pct): share of buckets above capacity when rows fall on buckets by a hash, for each capacity and fill factor.

    The hash is of text by md5, so other engines can replay it.
    """
    cases = spark.createDataFrame([(c, float(f), f"{c}:{f}:", round(c * f * buckets)) for c in capacities for f in fills], "capacity int, fill double, name string, rows long")
    rows = cases.select("capacity", "fill", "name", F.explode(F.sequence(F.lit(0).cast("long"), F.col("rows") - 1)).alias("id"))
    drawn = F.conv(F.substring(F.md5(F.concat("name", F.col("id").cast("string"))), 1, 8), 16, 10).cast("long") % buckets
    counts = rows.groupBy("capacity", "fill", drawn.alias("bucket")).agg(F.count("*").alias("n"))
    return counts.groupBy("capacity", "fill").agg((100.0 * F.count_if(F.col("n") > F.col("capacity")) / buckets).alias("pct"))


def repair_overflow(df: DataFrame, on: On, k: int, capacity: int, mode: str = "resplit", fan: int = 8, seed: int = 0, family: str = "xx64") -> DataFrame:
    """Split rows (bucket, part) in which heavy buckets are taken apart.

    resplit: rows of buckets above capacity get a part by a fresh hash of the key, so equal keys still meet. multipass: a part by
    a hash of the row, for a join that scans the other side once for each part. sort: heavy buckets keep one part
    and are sorted by key, so memory does not matter. Only the list of heavy buckets, at most k rows, is broadcast.
    """
    if mode not in ("resplit", "multipass", "sort"):
        raise ValueError(f"mode is resplit, multipass or sort, not {mode!r}")
    cut = split(df, on, k, seed, family, exchange=False)
    heavy = bucket_histogram(cut).where(F.col("n") > capacity).select("bucket", F.lit(True).alias("__heavy"))
    marked = cut.join(F.broadcast(heavy), "bucket", "left")
    names = [p[0] for p in key_pairs(on)]
    by_key = bucket_of(encoded_keys(df, names), fan, seed + 1, family)
    row = F.concat_ws("|", *[F.coalesce(F.col(c).cast("long").cast("string") if df.schema[c].dataType.typeName() == "double" else F.col(c).cast("string"), F.lit("null")) for c in df.columns])
    by_row = F.conv(F.substring(F.md5(row), 1, 8), 16, 10).cast("long") % fan
    part = F.when(F.col("__heavy"), by_key if mode == "resplit" else by_row).otherwise(F.lit(0)) if mode != "sort" else F.lit(0)
    out = marked.withColumn("part", part.cast("int")).drop("__heavy").select(*df.columns, "bucket", "part").repartition("bucket", "part")
    return out.sortWithinPartitions("bucket", *names) if mode == "sort" else out
