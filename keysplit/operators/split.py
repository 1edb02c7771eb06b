"""Splitting operands into buckets by a hash of the key, in one stage or along a tree of several."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.keys import On, bucket_of, encoded_keys, key_hash, key_pairs
from ..model.tree import leaf_depths, levels


@dataclass(frozen=True)
class StageSpec:
    """One split stage: its fan-out, the seed of its hash function and the subtables it makes."""

    stage: int
    fanout: int
    seed: int
    subtables: int


def split(df: DataFrame, on: On, k: int, seed: int = 0, family: str = "xx64", side: int = 0, bucket: str = "bucket", exchange: bool = True) -> DataFrame:
    """Rows of df with their bucket. With `exchange`, bucket i is partition i; equal keys share a bucket in both operands.

    The bucket number itself is the partition, so no second hash leaves partitions empty and a join on (bucket, key) needs no more exchange.
    """
    if k < 1:
        raise ValueError("a split has at least one bucket")
    keys = encoded_keys(df, [p[side] for p in key_pairs(on)])
    out = df.withColumn(bucket, bucket_of(keys, k, seed, family))
    return out.repartitionById(k, bucket) if exchange else out


def split_staged(df: DataFrame, on: On, k: int, fanout: int, seed: int = 0, family: str = "xx64", side: int = 0) -> tuple[list[StageSpec], DataFrame]:
    """Stages and rows of a split into k leaves along a balanced tree of the given fan-out.

    Rows get `bucket` (0 to k - 1), the leaf's `depth`, and one `digit_p` for each level. The leaf comes from one hash of the key; its
    digits are its path in the tree. Leaves at the lesser depth skip the last exchange.
    """
    if fanout < 2 or k < 1:
        raise ValueError("a staged split needs a fan-out of two or more and one leaf or more")
    depths = leaf_depths(fanout, k)
    total = max(levels(fanout, k), 1)
    keys = encoded_keys(df, [p[side] for p in key_pairs(on)])
    out = df.withColumn("bucket", bucket_of(keys, k, seed, family))
    shallow = sum(d < total for d in depths)  # the first leaves end one level higher
    depth = F.when(F.col("bucket") < shallow, F.lit(total - 1)).otherwise(F.lit(total))
    # a shallow leaf is one node of the last level but one; deeper leaves follow and fill the nodes left over
    node = F.when(F.col("bucket") < shallow, F.col("bucket") * fanout).otherwise(F.lit(shallow * fanout) + F.col("bucket") - shallow)
    out = out.withColumn("depth", depth.cast("int")).withColumn("__node", node.cast("long"))
    for p in range(total):
        out = out.withColumn(f"digit_{p}", (F.floor(F.col("__node") / fanout ** (total - 1 - p)) % fanout).cast("int"))
    specs = []
    for p in range(total):
        subtables = min(k, fanout ** (p + 1))
        specs.append(StageSpec(p, fanout, seed, subtables))
        prefix = F.floor(F.col("__node") / fanout ** (total - 1 - p)).cast("int")
        parts = fanout ** (p + 1)
        if p + 1 == total and shallow and p:
            above = out.where("depth < %d" % total)
            below = out.where("depth = %d" % total).repartitionById(parts, prefix)
            out = above.unionByName(below)
        else:
            out = out.repartitionById(parts, prefix)
    return specs, out.drop("__node")


def bucket_histogram(df: DataFrame, bucket: str = "bucket") -> DataFrame:
    """(bucket, n) of split rows."""
    return df.groupBy(bucket).agg(F.count("*").alias("n"))


def routed(df: DataFrame, on: On, k: int, seed: int, side: int) -> DataFrame:
    """Rows with a hash that no key of theirs decides alone; used to chunk an operand the same way on every retry."""
    return df.withColumn("__chunk", F.pmod(key_hash([F.struct(*encoded_keys(df, df.columns))], seed), F.lit(k)).cast("int"))
