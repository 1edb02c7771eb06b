"""Bit-vector filters: rows whose key can have no partner are dropped before they are shuffled.

A filter is a small DataFrame (filter_id, word_id, bits) with 32 bits in a word, so other engines can count them. Its size is
fixed by the number of bits, never by the data, and checked before it is broadcast.
"""

from __future__ import annotations

import math
from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.keys import On, bucket_of, encoded_keys, key_pairs
from .written import written

WORD = 32
MAX_BITS = 1 << 26


def _sized(bits: int, seeds: Sequence[int]) -> int:
    if bits < 1 or bits > MAX_BITS:
        raise ValueError(f"a filter has 1 to {MAX_BITS} bits, not {bits}")
    if not seeds or len(set(seeds)) < len(seeds):
        raise ValueError("serial filters need distinct seeds")
    return max(1, bits // len(seeds))


def build_filter(df: DataFrame, on: On, bits: int = 1 << 22, seeds: Sequence[int] = (0,), family: str = "xx64", side: int = 0) -> DataFrame:
    """Filter of the keys of df. Several seeds share the bits between serial filters. side: which names of `on` df has.

    Rows with a null in the key set no bit, for they match nothing in a join. The scan reads the key columns only, and each
    map task folds its bits before the one small shuffle.
    """
    each = _sized(bits, seeds)
    names = [p[side] for p in key_pairs(on)]
    keys = encoded_keys(df, names)
    hashed = df.where(reduce(lambda x, y: x & y, [F.col(n).isNotNull() for n in names])).select(
        F.array(*[bucket_of(keys, each, s, family) for s in seeds]).alias("bit_nos")
    )
    spread = hashed.select(F.posexplode("bit_nos").alias("filter_id", "bit_no"))
    word = F.floor(F.col("bit_no") / WORD).cast("long")
    return spread.groupBy("filter_id", word.alias("word_id")).agg(
        F.bit_or(F.expr(f"shiftleft(1L, bit_no % {WORD})")).alias("bits")
    )


def apply_filter(
    df: DataFrame,
    on: On,
    filt: DataFrame,
    bits: int = 1 << 22,
    seeds: Sequence[int] = (0,),
    family: str = "xx64",
    side: int = 1,
    keep: str = "pass",
    flag: str = "may_match",
) -> DataFrame:
    """Rows of df that pass all the serial filters; keep='fail' the others, 'flag' all with a boolean column.

    The filter's words are broadcast: at most bits / 32 rows. A row with a null in its key fails.
    """
    each = _sized(bits, seeds)
    if keep not in ("pass", "fail", "flag"):
        raise ValueError(f"keep is pass, fail or flag, not {keep!r}")
    names = [p[side] for p in key_pairs(on)]
    keys = encoded_keys(df, names)
    ok: Column = F.lit(True)
    out = df
    for n in names:
        ok = ok & F.col(n).isNotNull()
    numbers = {s: f"__bit_{k}" for k, s in enumerate(seeds)}
    out = out.withColumns({c: bucket_of(keys, each, s, family) for s, c in numbers.items()})
    for k, s in enumerate(seeds):
        words = filt.where(F.col("filter_id") == k).select(F.col("word_id").alias(f"__word_{k}"), F.col("bits").alias(f"__bits_{k}"))
        at = F.floor(F.col(numbers[s]) / WORD).cast("long")
        out = out.join(F.broadcast(words), at == F.col(f"__word_{k}"), "inner" if keep == "pass" else "left")
        ok = ok & (F.coalesce(F.getbit(F.col(f"__bits_{k}"), (F.col(numbers[s]) % WORD)), F.lit(0)) == 1)
    if keep == "flag":
        return out.select(*df.columns, ok.alias(flag))
    return out.where(ok if keep == "pass" else ~ok).select(*df.columns)


def filter_stats(filt: DataFrame, bits: int, keys: int | None = None, serial: int = 1) -> DataFrame:
    """(filter_id, bits_set, density, predicted): bits set beside the expectation for that many distinct keys."""
    each = max(1, bits // serial)
    stats = filt.groupBy("filter_id").agg(F.sum(F.bit_count("bits")).cast("long").alias("bits_set"))
    predicted = F.lit(None).cast("double") if keys is None else F.lit(each * (1 - math.exp(-keys / each)))
    return stats.select("filter_id", "bits_set", (F.col("bits_set") / F.lit(each)).alias("density"), predicted.alias("predicted"))


def pass_through(df: DataFrame, other: DataFrame, on: On, filt: DataFrame, bits: int, seeds: Sequence[int] = (0,), family: str = "xx64", keys: int | None = None) -> DataFrame:
    """One row (n_rows, survivors, true_matches, false_passes, predicted) for the second operand read through a filter of the first.

    predicted adds the true matches to the expected share of the rest.
    """
    from .joins import semi_join

    each, j = max(1, bits // len(seeds)), len(seeds)
    flagged = apply_filter(df, on, filt, bits, seeds, family, keep="flag", flag="__pass")
    rows = flagged.agg(F.count("*").alias("n_rows"), F.count_if("__pass").alias("survivors"))
    swapped = [(b, a) for a, b in key_pairs(on)]
    true = semi_join(df, other, swapped).agg(F.count("*").alias("true_matches"))
    share = F.lit(None).cast("double") if keys is None else F.lit((1 - math.exp(-keys / each)) ** j)
    return rows.join(F.broadcast(true)).select(
        "n_rows",
        "survivors",
        "true_matches",
        (F.col("survivors") - F.col("true_matches")).alias("false_passes"),
        (F.col("true_matches") + (F.col("n_rows") - F.col("true_matches")) * share).alias("predicted"),
    )


def choose_filter_side(a: DataFrame, b: DataFrame, on: On, by: str = "rows") -> str:
    """'a' or 'b': the operand with fewer rows, or with by='ndv' fewer distinct keys (estimated)."""
    pairs = key_pairs(on)
    if by == "rows":
        counts = [x.count() for x in (a, b)]
    elif by == "ndv":
        counts = [
            x.agg(F.approx_count_distinct(F.struct(*encoded_keys(x, [p[k] for p in pairs])))).first()[0] for k, x in enumerate((a, b))
        ]
    else:
        raise ValueError(f"by is rows or ndv, not {by!r}")
    return "a" if counts[0] <= counts[1] else "b"


def filter_exchange(
    a: DataFrame, b: DataFrame, on: On, rounds: int = 1, bits: int = 1 << 22, family: str = "xx64", seed: int = 0, serial: int = 1, sides: str = "ab", first: str = "a"
) -> tuple[DataFrame, DataFrame]:
    """Operands reduced in turn, each round with fresh hash functions: the first one's filter thins the other, whose filter then thins the first.

    sides: operands that may lose rows. Every filter is written before its use, so scans grow with the rounds and no faster.
    """
    held = {"a": a, "b": b}
    order = "ab" if first == "a" else "ba"
    for r in range(rounds):
        for step, (maker, thinned) in enumerate((order, order[::-1])):
            if thinned not in sides:
                continue
            seeds = tuple(seed + (2 * r + step) * serial + j for j in range(serial))
            marks = written(build_filter(held[maker], on, bits, seeds, family, side="ab".index(maker)))
            held[thinned] = apply_filter(held[thinned], on, marks, bits, seeds, family, side="ab".index(thinned))
    return held["a"], held["b"]


def split_filtered(
    a: DataFrame, b: DataFrame, on: On, fanout: int, stages: int, bits: int = 1 << 22, family: str = "xx64", seed: int = 0, exchange: bool = False
) -> list[tuple[DataFrame, DataFrame]]:
    """Operands after each split stage of a filter cascade; at stage p each of fanout**(p-1) subtables has a filter of its own.

    The subtable's number is part of the key of a filter word, so the density falls by the fan-out at each stage
    while the bits per subtable stay. At every stage a's filter thins b and b's, by another function, thins a. Filters are written before their use. With
    exchange, both operands then move to the subtables of the next stage, bucket i to partition i; the last move is left to the
    join of the buckets, of which there are fanout**stages. Element p of the result is (a, b) after stage p + 1.
    """
    if bits * fanout ** (stages - 1) > MAX_BITS:
        raise ValueError(f"the last stage would need more than {MAX_BITS} filter bits")
    pairs = key_pairs(on)
    held, out = [a, b], []
    for p in range(stages):
        subtables = fanout**p
        for maker, thinned, which in ((0, 1, seed + 100 + 2 * p), (1, 0, seed + 101 + 2 * p)):
            cells = []
            for side in (maker, thinned):
                df, names = held[side], [x[side] for x in pairs]
                keys = encoded_keys(df, names)
                cell = bucket_of(keys, subtables, seed, family).cast("long") * bits + bucket_of(keys, bits, which, family)
                cells.append(df.where(reduce(lambda x, y: x & y, [F.col(n).isNotNull() for n in names])).withColumn("__cell", cell))
            marks = written(build_filter(cells[0], "__cell", bits * subtables, (0,), "modular"))
            held[thinned] = apply_filter(cells[1], "__cell", marks, bits * subtables, (0,), "modular", side=0).drop("__cell")
        if exchange and p + 1 < stages:
            for side in (0, 1):
                keys = encoded_keys(held[side], [x[side] for x in pairs])
                held[side] = held[side].repartitionById(subtables * fanout, bucket_of(keys, subtables * fanout, seed, family))
        out.append((held[0], held[1]))
    return out
