"""Projection without duplicates, union, intersection, difference, division and grouping, by interchangeable methods.

Rows compare null-safe here: two nulls are equal. Every method gives the same set of rows.
"""

from __future__ import annotations

from collections.abc import Mapping, Sequence
from functools import reduce
from warnings import warn

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.keys import bucket_of, encoded, encoded_keys, key_hash
from ..model.tree import pieces
from . import bitfilter
from .joins import BROADCAST_BYTES, MAX_PASSES, default_parts, join
from .written import written


def _check(method: str, legal: Sequence[str]) -> str:
    if method == "auto":
        return "ph"
    if method not in legal:
        raise ValueError(f"{method!r} is not a method of this operator; legal: {', '.join(legal)}")
    return method


def row_key(df: DataFrame, cols: Sequence[str]) -> Column:
    """A hash of a row that tells nulls apart; never null."""
    return key_hash([*encoded_keys(df, cols), *[F.col(c).isNull() for c in cols]], 3)


def _aligned(a: DataFrame, b: DataFrame) -> DataFrame:
    if set(a.columns) != set(b.columns):
        raise ValueError(f"operands need the same columns: {a.columns} and {b.columns}")
    return b.select(*a.columns)


# ---- projection


def project(df: DataFrame, cols: Sequence[str], method: str = "auto", parts: int | None = None, passes: int = 1) -> DataFrame:
    """Distinct rows of the named columns.

    nl: passes over parts of the input, each keeping what no earlier pass kept; sm: sort and keep the first of equals; ph: split, then a
    hash table in each bucket. Filters hardly remove a row here, so phf falls back to ph with a warning.
    """
    if not cols:
        raise ValueError("a projection needs a column")
    if method == "phf":
        warn("filters don't help a projection; using ph", stacklevel=2)
        method = "ph"
    method, rows = _check(method, ("nl", "sm", "ph")), df.select(*cols)
    if method == "nl":
        if passes > MAX_PASSES:
            raise ValueError(f"{passes} passes are more than {MAX_PASSES}")
        chunk = F.pmod(key_hash([row_key(df, df.columns)], 5), F.lit(passes))
        kept: list[DataFrame] = []
        for p in range(passes):
            new = df.where(chunk == p).select(*cols).dropDuplicates() if passes > 1 else rows.dropDuplicates()
            for old in kept:
                new = join(new, old, list(cols), "left_anti", "sm", null_safe=True)
            kept.append(new)
        return reduce(DataFrame.unionByName, kept)
    if method == "sm":
        order = Window.partitionBy(*encoded_keys(rows, cols)).orderBy(F.lit(0))
        return rows.withColumn("__at", F.row_number().over(order)).where("__at = 1").drop("__at")
    if parts is None:  # Spark's own split by a hash, after equal rows of a task have met
        return rows.dropDuplicates()
    return _bucketed(rows, parts).drop("__bucket")


def _bucketed(rows: DataFrame, k: int) -> DataFrame:
    """Distinct rows with their __bucket, which is their partition."""
    cols = rows.columns
    return rows.withColumn("__bucket", bucket_of([row_key(rows, cols)], k)).repartitionById(k, "__bucket").dropDuplicates(["__bucket", *cols])


def _merged(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row (columns, __in) for each distinct row of both operands, sorted together; __in: 1 in a, 2 in b, 3 in both."""
    both = a.withColumn("__in", F.lit(1)).unionByName(b.withColumn("__in", F.lit(2)))
    order = Window.partitionBy(*encoded_keys(both, a.columns)).orderBy("__in")
    ends = both.select(*a.columns, F.first("__in").over(order).alias("__low"), F.last("__in").over(order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("__high"), F.row_number().over(order).alias("__at"))
    return ends.where("__at = 1").select(*a.columns, F.col("__low").bitwiseOR(F.col("__high")).alias("__in"))


def _bucket_pairs(a: DataFrame, b: DataFrame, k: int, how: str) -> DataFrame:
    """Distinct rows of both operands by bucket, joined null-safe; __hit marks rows of a that b has."""
    left = _bucketed(a, k)
    right = _bucketed(b, k).select(*[F.col(c).alias(f"__of_b_{c}") for c in a.columns], F.col("__bucket").alias("__bucket_of_b"), F.lit(1).alias("__hit"))
    same = reduce(lambda x, y: x & y, [encoded(c, a.schema[c].dataType).eqNullSafe(encoded(f"__of_b_{c}", a.schema[c].dataType)) for c in a.columns])
    return left.join(right.hint("shuffle_hash"), (F.col("__bucket") == F.col("__bucket_of_b")) & same, how)


# ---- set operations


def union(a: DataFrame, b: DataFrame, method: str = "auto", parts: int | None = None, bits: int = 1 << 22) -> DataFrame:
    """Rows of either, once each. With filters, rows that the other's filter rejects skip the cross check."""
    method, b = _check(method, ("nl", "sm", "ph", "phf")), _aligned(a, b)
    if method == "phf":
        a2, b2 = _keyed(a), _keyed(b)
        fa, fb = written(bitfilter.build_filter(a2, "__h", bits)), written(bitfilter.build_filter(b2, "__h", bits))
        only_a = bitfilter.apply_filter(a2, "__h", fb, bits, keep="fail").select(*a.columns)
        only_b = bitfilter.apply_filter(b2, "__h", fa, bits, keep="fail").select(*a.columns)
        both = bitfilter.apply_filter(a2, "__h", fb, bits).unionByName(bitfilter.apply_filter(b2, "__h", fa, bits)).select(*a.columns)
        return reduce(DataFrame.unionByName, [project(x, a.columns, "ph", parts) for x in (only_a, only_b, both)])
    if method == "nl":
        first = project(a, a.columns, "nl")
        return first.unionByName(join(project(b, a.columns, "nl"), first, list(a.columns), "left_anti", "nl", null_safe=True))
    return project(a.unionByName(b), a.columns, method, parts)


def intersect(a: DataFrame, b: DataFrame, method: str = "auto", parts: int | None = None, bits: int = 1 << 22, rounds: int = 1) -> DataFrame:
    """Rows of both, once each."""
    method, b = _check(method, ("nl", "sm", "ph", "phf")), _aligned(a, b)
    cols = list(a.columns)
    if method == "sm":
        return _merged(a, b).where("__in = 3").select(*cols)
    if method == "nl":
        return join(project(a, cols, "ph"), b, cols, "left_semi", "nl", null_safe=True)
    parts = parts or default_parts(a, b)
    if method == "phf":
        a2, b2 = bitfilter.filter_exchange(_keyed(a), _keyed(b), "__h", rounds, bits)
        a, b = a2.select(*cols), b2.select(*cols)
    return _bucket_pairs(a, b, parts, "inner").select(*cols)


def difference(a: DataFrame, b: DataFrame, method: str = "auto", parts: int | None = None, bits: int = 1 << 22, passes: int | None = None) -> DataFrame:
    """Rows of a that b lacks, once each. b is the side held in memory, so it sets the passes or buckets."""
    method, b = _check(method, ("nl", "sm", "ph", "phf")), _aligned(a, b)
    cols = list(a.columns)
    if method == "sm":
        return _merged(a, b).where("__in = 1").select(*cols)
    if method == "nl":
        return join(project(a, cols, "ph"), b, cols, "left_anti", "nl", passes=passes, null_safe=True)
    parts = parts or default_parts(a, b)
    left = lambda x, y: _bucket_pairs(x, y, parts, "left").where("__hit is null").select(*cols)
    if method == "ph":
        return left(a, b)
    a2, b2 = _keyed(a), _keyed(b)
    fb = written(bitfilter.build_filter(b2, "__h", bits))
    sure = bitfilter.apply_filter(a2, "__h", fb, bits, keep="fail").select(*cols)
    open_ = bitfilter.apply_filter(a2, "__h", fb, bits)
    thin = bitfilter.apply_filter(b2, "__h", written(bitfilter.build_filter(open_, "__h", bits, (1,))), bits, (1,)).select(*cols)
    return project(sure, cols, "ph", parts).unionByName(left(open_.select(*cols), thin))


def union_all(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.unionAll(_aligned(a, b))


def intersect_all(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.intersectAll(_aligned(a, b))


def difference_all(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.exceptAll(_aligned(a, b))


def _keyed(df: DataFrame) -> DataFrame:
    return df.withColumn("__h", row_key(df, df.columns))


# ---- division


def divide(dividend: DataFrame, divisor: DataFrame, method: str = "auto", by: str = "quotient", parts: int | None = None, bits: int = 1 << 22) -> DataFrame:
    """Quotient rows that the dividend pairs with every row of the divisor; an empty divisor gives all of them.

    The divisor's columns are the dividend's other ones; its distinct rows are counted first. nl broadcasts it, sm sorts, ph splits by
    the quotient and broadcasts a divisor that is small enough (by='divisor' splits by the divisor and adds up the counts of buckets), phf thins the
    dividend before.
    """
    method = _check(method, ("nl", "sm", "ph", "phf"))
    d_cols = list(divisor.columns)
    q_cols = [c for c in dividend.columns if c not in d_cols]
    if not q_cols or any(c not in dividend.columns for c in d_cols):
        raise ValueError("the dividend has the divisor's columns and at least one more")
    if by not in ("quotient", "divisor"):
        raise ValueError(f"by is quotient or divisor, not {by!r}")
    wanted, rows = project(divisor, d_cols, "ph"), dividend.select(*q_cols, *d_cols)
    k = parts or default_parts(dividend, dividend)
    size = wanted.count()
    if not size:
        return project(rows, q_cols, "sm" if method == "sm" else "ph", None if method == "nl" else k)
    if method == "phf":
        marks = written(bitfilter.build_filter(_keyed(wanted), "__h", bits))
        rows = bitfilter.apply_filter(rows.withColumn("__h", row_key(rows, d_cols)), "__h", marks, bits).select(*q_cols, *d_cols)
    width = sum(20 if f.dataType.typeName() in ("string", "binary", "array", "map", "struct") else 8 for f in wanted.schema.fields)
    fits = pieces(size * width, BROADCAST_BYTES) == 1
    if method == "nl" and not fits:
        raise ValueError("the divisor is too large for a nested loop")
    if method == "sm":
        held = project(join(rows, wanted, d_cols, "left_semi", "sm", null_safe=True), rows.columns, "sm")
        counts = aggregate(held, q_cols, {"__n": F.count("*")}, "sm")
    elif by == "divisor":  # a bucket's quotient rows count what they have of the bucket's divisor rows
        held = join(rows, wanted, d_cols, "left_semi", "ph", null_safe=True, parts=parts or 8)
        bucket = bucket_of([row_key(held, d_cols)], parts or 8)
        counts = held.dropDuplicates().groupBy(bucket.alias("__part"), *q_cols).agg(F.count("*").alias("__m")).groupBy(*q_cols).agg(F.sum("__m").alias("__n"))
    else:
        held = join(rows, wanted, d_cols, "left_semi", "nl" if fits else "ph", passes=1 if fits else None, null_safe=True)
        if method == "nl":
            counts = held.dropDuplicates().groupBy(*q_cols).agg(F.count("*").alias("__n"))
        else:  # all rows of a quotient row share a bucket, where each pair counts once
            dealt = held.withColumn("__b", bucket_of([row_key(held, q_cols)], k)).repartitionById(k, "__b")
            counts = dealt.dropDuplicates(["__b", *q_cols, *d_cols]).groupBy("__b", *q_cols).agg(F.count("*").alias("__n"))
    return counts.where(F.col("__n") == size).select(*q_cols)


# ---- grouping


def aggregate(df: DataFrame, by: Sequence[str], aggs: Mapping[str, Column], method: str = "auto", parts: int | None = None, passes: int = 1) -> DataFrame:
    """One row for each group. nl: passes over the input, each for a share of the groups; sm: rows sorted by group and folded in order; ph: split by group,
    each bucket by itself."""
    method = _check(method, ("nl", "sm", "ph"))
    if not by or not aggs:
        raise ValueError("a grouping needs columns and aggregates")
    columns = [expr.alias(name) for name, expr in aggs.items()]
    if method == "nl":
        if passes > MAX_PASSES:
            raise ValueError(f"{passes} passes are more than {MAX_PASSES}")
        chunk = F.pmod(key_hash([row_key(df, by)], 5), F.lit(passes))
        return reduce(DataFrame.unionByName, [df.where(chunk == p).groupBy(*by).agg(*columns) for p in range(passes)])
    if method == "sm":  # an aggregate that is text can't be kept in a hash table, so Spark folds sorted rows
        folded = df.repartition(*by).sortWithinPartitions(*by).groupBy(*by).agg(*columns, F.max(F.lit("sorted")).alias("__how"))
        return folded.where("__how is not null").drop("__how")
    if parts is None:  # Spark's own split: partial groups before the exchange
        return df.groupBy(*by).agg(*columns)
    dealt = df.withColumn("__b", bucket_of([row_key(df, by)], parts)).repartitionById(parts, "__b")
    return dealt.groupBy("__b", *by).agg(*columns).drop("__b")


def estimate_groups(df: DataFrame, by: Sequence[str], how: str = "hll", fraction: float = 0.1) -> DataFrame:
    """One row (est_groups, upper_bound): groups estimated by a sketch or a sample, and the bound of one group for each row."""
    if how not in ("upper", "hll", "sample"):
        raise ValueError(f"how is upper, hll or sample, not {how!r}")
    key = row_key(df, by)
    if how == "hll":
        estimate = F.hll_sketch_estimate(F.hll_sketch_agg(key))
    elif how == "sample":  # distinct keys whose hash falls in the sample stand for all; md5, so that SQL can replay it
        text = F.concat_ws("|", *[F.coalesce(F.col(c).cast("string"), F.lit("null")) for c in by])
        inside = F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long") % 10_000 < int(fraction * 10_000)
        estimate = (F.count_distinct(F.when(inside, key)) / fraction).cast("long")
    else:
        estimate = F.count("*")
    return df.agg(estimate.alias("est_groups"), F.count("*").alias("upper_bound"))
