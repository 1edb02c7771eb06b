"""Choice of method from operand sizes, statistics, measured reports and calibration."""

from __future__ import annotations

import time
from dataclasses import dataclass, replace
from fractions import Fraction

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from ..functions.keys import On, encoded_keys, key_pairs
from ..model import costs
from ..model.filters import best_filter_count
from ..model.params import CostParams, Workspace
from ..model.tree import pieces
from ..operators.joins import MAX_PASSES, estimated_bytes, join


@dataclass(frozen=True)
class OperandStats:
    bytes: float
    rows: float | None = None
    keys: float | None = None
    sorted: bool = False


@dataclass(frozen=True)
class Plan:
    """What to run: method, buckets, stages, passes, serial filters, and the cost of each candidate in model milliseconds."""

    method: str
    buckets: int
    stages: Fraction
    passes: int
    filters: int
    candidates: tuple[tuple[str, float], ...]

    def explain(self) -> str:
        costs_ = ", ".join(f"{m} {ms:.0f} ms" for m, ms in self.candidates)
        return f"{self.method}: {self.buckets} buckets, {float(self.stages):.2f} stages, {self.passes} passes, {self.filters} filters; {costs_}"


def collect_stats(df: DataFrame, on: On | None = None, by: str = "size", side: int = 0) -> OperandStats:
    """Size from Catalyst without a job; by='rows' counts, by='ndv' also estimates distinct keys."""
    size = float(estimated_bytes(df))
    if by == "size":
        return OperandStats(size)
    if by == "rows" or on is None:
        return OperandStats(size, float(df.count()))
    keys = encoded_keys(df, [p[side] for p in key_pairs(on)])
    row = df.agg(F.count("*"), F.approx_count_distinct(F.struct(*keys))).first()
    return OperandStats(size, float(row[0]), float(row[1]))


def choose_method(a: OperandStats, b: OperandStats, ws: Workspace, need_order: bool = False, op: str = "join", p: CostParams = costs.DEFAULT, filters: bool = False, held: bool = False) -> Plan:
    """The method with the least model time; sorting is considered if its order is needed or both operands have it.

    held: a must be the operand in memory; otherwise the smaller one is.
    """
    small, large = (a, b) if held or a.bytes <= b.bytes else (b, a)
    names = ["nl", "ph"] + ["phf"] * filters
    if need_order or a.sorted and b.sorted:
        names = ["sm"]
    if op in ("project", "aggregate"):
        names = ["ph"]
    passes = pieces(small.bytes, ws.bytes)
    if passes > MAX_PASSES and "ph" in names and "nl" in names:
        names.remove("nl")
    times = []
    for m in names:
        extra = {"sorted_a": small.sorted, "sorted_b": large.sorted} if m == "sm" else {}
        times.append((m, costs.METHODS[m](small.bytes, large.bytes, ws, p, **extra).total_ms))
    method = min(times, key=lambda x: x[1])[0]
    load = (small.keys or small.rows or small.bytes / p.row_bytes) / ws.filter_bits
    return Plan(method, passes, costs.split_stages(small.bytes, ws), passes, best_filter_count(load), tuple(times))


def calibrate(spark: SparkSession, rows: int = 400_000) -> CostParams:
    """Times of a row's hash, comparison, move and insertion, and of a page, from a few small jobs on this cluster."""

    def ms(df: DataFrame) -> float:
        df.write.format("noop").mode("overwrite").save()
        began = time.perf_counter()
        df.write.format("noop").mode("overwrite").save()
        return (time.perf_counter() - began) * 1000 / rows

    base = spark.range(rows).select("id", F.col("id").cast("string").alias("s"))
    move = ms(base)
    hashed = max(ms(base.withColumn("h", F.xxhash64("id", "s"))) - move, 0.0)
    put = max(ms(base.groupBy("id").agg(F.first("s"))) - move, move)
    cmp_ = max(ms(base.sortWithinPartitions("s")) - move, 0.0) / 18
    page = ms(base.repartition(8, "id")) * 4096 / 24
    return replace(costs.DEFAULT, t_page=page, t_put=put, t_hash=hashed, t_cmp=cmp_, t_move=move, row_bytes=24)


@dataclass(frozen=True)
class RunReport:
    method: str
    rows_a: int
    rows_b: int
    rows_out: int
    seconds: float
    exchanges: int
    broadcasts: int


def run_report(a: DataFrame, b: DataFrame, on: On, method: str, **options) -> RunReport:
    """Runs a join into the void and counts rows of its operands and result, its exchanges and broadcasts, and its time."""
    seen = [Observation(n) for n in ("a", "b", "out")]
    watched = join(a.observe(seen[0], F.count(F.lit(1)).alias("n")), b.observe(seen[1], F.count(F.lit(1)).alias("n")), on, method=method, **options)
    watched = watched.observe(seen[2], F.count(F.lit(1)).alias("n"))
    began = time.perf_counter()
    watched.write.format("noop").mode("overwrite").save()
    seconds = time.perf_counter() - began
    plan = watched._jdf.queryExecution().executedPlan().toString()
    return RunReport(method, *(o.get["n"] for o in seen), seconds, plan.count(" Exchange ") + plan.count("-Exchange "), plan.count("BroadcastExchange"))
