"""Joins beyond equality, top rows, groupings and user functions around the key-matching operators."""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def range_join(points: DataFrame, spans: DataFrame, at: str, low: str, high: str, width: float) -> DataFrame:
    """Pairs with low <= at < high. Both sides meet in bins of the given width, so the join is an equi-join with a check.

    A span falls in (high - low) / width bins; choose a width near the usual length.
    """
    if width <= 0:
        raise ValueError("the width of a bin is positive")
    bins = spans.where(F.col(low) < F.col(high)).withColumn("__bin", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    found = points.withColumn("__bin", F.floor(F.col(at) / width)).join(bins, "__bin")
    return found.where((F.col(at) >= F.col(low)) & (F.col(at) < F.col(high))).drop("__bin")


def interval_join(a: DataFrame, b: DataFrame, a_span: tuple[str, str], b_span: tuple[str, str], width: float) -> DataFrame:
    """Pairs of overlapping half-open intervals, each pair once: it counts in the first bin that both reach."""
    (al, ah), (bl, bh) = a_span, b_span
    left = a.where(F.col(al) < F.col(ah)).withColumn("__bin", F.explode(F.sequence(F.floor(F.col(al) / width), F.floor(F.col(ah) / width))))
    right = b.where(F.col(bl) < F.col(bh)).withColumn("__bin", F.explode(F.sequence(F.floor(F.col(bl) / width), F.floor(F.col(bh) / width))))
    first = F.floor(F.greatest(F.col(al), F.col(bl)) / width)
    overlap = (F.col(al) < F.col(bh)) & (F.col(bl) < F.col(ah))
    return left.join(right, "__bin").where(overlap & (F.col("__bin") == first)).drop("__bin")


def asof_join(a: DataFrame, b: DataFrame, by: str, at: str, values: Sequence[str], tolerance: Column | None = None) -> DataFrame:
    """Every row of a with the values of the latest row of b that has the same `by` and isn't later; b has columns by, at and values."""
    merged = a.select(F.col(by), F.col(at), F.struct(*a.columns).alias("__row"), F.lit(None).cast(b.select(F.struct(at, *values)).schema[0].dataType).alias("__b"), F.lit(1).alias("__kind"))
    other = b.select(F.col(by), F.col(at), F.lit(None).cast(merged.schema["__row"].dataType).alias("__row"), F.struct(at, *values).alias("__b"), F.lit(0).alias("__kind"))
    order = Window.partitionBy(by).orderBy(at, "__kind").rowsBetween(Window.unboundedPreceding, 0)
    found = merged.unionByName(other).withColumn("__last", F.last("__b", ignorenulls=True).over(order)).where("__kind = 1")
    last = F.col("__last") if tolerance is None else F.when(F.col(f"__last.{at}") + tolerance >= F.col(at), F.col("__last"))
    return found.select("__row.*", last.alias("__l")).select(*a.columns, *[F.col(f"__l.{v}").alias(v) for v in values])


def theta_join(a: DataFrame, b: DataFrame, condition: Column) -> DataFrame:
    """Any condition; b is broadcast and must be small."""
    return a.join(F.broadcast(b), condition)


def top_k(df: DataFrame, order: Sequence[Column], k: int) -> DataFrame:
    """The first k rows; every task keeps k."""
    return df.orderBy(*order).limit(k)


def top_k_per_group(df: DataFrame, group: Sequence[str], order: Sequence[Column], k: int) -> DataFrame:
    """The first k rows of each group; Spark cuts each task's groups to k before the exchange."""
    return df.withColumn("__at", F.row_number().over(Window.partitionBy(*group).orderBy(*order))).where(F.col("__at") <= k).drop("__at")


def grouping_sets(df: DataFrame, sets: Sequence[Sequence[str]], aggs: Mapping[str, Column]) -> DataFrame:
    """Aggregates over several groupings in one pass."""
    by = list(dict.fromkeys(c for s in sets for c in s))
    return df.groupingSets([[F.col(c) for c in s] for s in sets], *by).agg(*[v.alias(k) for k, v in aggs.items()])


def functions(return_type: str = "double"):
    """Factories of Python functions that run over Arrow batches: (row-wise, vectorized, grouped aggregate)."""
    return F.udf(returnType=return_type, useArrow=True), F.pandas_udf(return_type), F.pandas_udf(return_type, F.PandasUDFType.GROUPED_AGG)
