"""Streaming forms of the key-matching operators."""

from __future__ import annotations

from collections.abc import Callable, Iterator, Mapping, Sequence

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.keys import On
from ..operators import bitfilter
from ..operators.joins import join


def stream_project(stream: DataFrame, cols: Sequence[str], at: str, delay: str) -> DataFrame:
    """Distinct rows within the watermark; the state forgets keys once the watermark has passed them."""
    return stream.withWatermark(at, delay).dropDuplicatesWithinWatermark(list(cols))


def stream_aggregate(stream: DataFrame, at: str, delay: str, by: Sequence[str], aggs: Mapping[str, Column], window: str = "tumbling", size: str = "1 hour", slide: str | None = None) -> DataFrame:
    """Grouped aggregates over tumbling, sliding or session windows; rows later than the delay are dropped."""
    if window not in ("tumbling", "sliding", "session"):
        raise ValueError(f"window is tumbling, sliding or session, not {window!r}")
    span = F.session_window(at, size) if window == "session" else F.window(at, size, slide if window == "sliding" else None)
    out = stream.withWatermark(at, delay).groupBy(span.alias("span"), *by).agg(*[v.alias(k) for k, v in aggs.items()])
    return out.select(F.col("span.start").alias("start"), F.col("span.end").alias("end"), *by, *aggs)


def stream_join_static(stream: DataFrame, static: DataFrame, on: On, bits: int | None = None) -> DataFrame:
    """Stream rows with their partner in a static operand; with bits, a filter of the static keys thins the stream first."""
    if bits:
        stream = bitfilter.apply_filter(stream, on, bitfilter.build_filter(static, on, bits, side=1), bits, side=0)
    return stream.join(static, on if isinstance(on, str) else list(on))


def stream_join(a: DataFrame, b: DataFrame, key: str, a_at: str, b_at: str, within: str, delay: str) -> DataFrame:
    """Pairs of two streams with equal keys whose times are at most `within` apart, b after a."""
    left, right = a.withWatermark(a_at, delay), b.withWatermark(b_at, delay).withColumnRenamed(key, "__key")
    near = (F.col(key) == F.col("__key")) & (F.col(b_at) >= F.col(a_at)) & (F.col(b_at) <= F.col(a_at) + F.expr(f"interval {within}"))
    return left.join(right, near).drop("__key")


def stream_running(stream: DataFrame, key: str, value: str) -> DataFrame:
    """Running count and sum of each key from the state of a hash list that lives across batches."""

    def step(k: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, total = state.get if state.exists else (0, 0.0)
        for part in parts:
            n, total = n + len(part), total + float(part[value].sum())
        state.update((n, total))
        yield pd.DataFrame({key: [k[0]], "n": [n], "total": [total]})

    kind = stream.schema[key].dataType.simpleString()
    return stream.select(key, value).groupBy(key).applyInPandasWithState(step, f"{key} {kind}, n long, total double", "n long, total double", "update", GroupStateTimeout.NoTimeout)


def per_batch(stream: DataFrame, other: DataFrame, on: On, sink: Callable[[DataFrame, int], None], how: str = "left_anti", method: str = "ph"):
    """Operators whose answers later rows could retract run on each batch by itself; sink gets the result and the batch number."""
    return stream.writeStream.foreachBatch(lambda rows, number: sink(join(rows, other, on, how, method), number))
