"""Key encoding and families of independent hash functions.

Hashes route rows; matching always compares the keys themselves, because xxhash64 skips nulls and may collide.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

On = str | Sequence[str] | Sequence[tuple[str, str]]

FAMILIES = ("xx64", "modular")


def key_pairs(on: On) -> list[tuple[str, str]]:
    """(name in the first operand, name in the second) of each key column."""
    given = [on] if isinstance(on, str) else list(on)
    if not given:
        raise ValueError("at least one key column is needed")
    pairs = [(k, k) if isinstance(k, str) else (k[0], k[1]) for k in given]
    if len({a for a, _ in pairs}) < len(pairs) or len({b for _, b in pairs}) < len(pairs):
        raise ValueError(f"a key column is named twice: {on}")
    return pairs


def encoded(column: Column | str, kind: T.DataType) -> Column:
    """A form of a key that hashes and compares alike: maps become sorted entries, negative zero becomes zero."""
    c = F.col(column) if isinstance(column, str) else column
    if isinstance(kind, T.MapType):
        return F.array_sort(F.map_entries(c))
    if isinstance(kind, (T.DoubleType, T.FloatType)):
        return F.when(c == 0, F.lit(0).cast(kind)).otherwise(c)
    return c


def encoded_keys(df: DataFrame, names: Sequence[str]) -> list[Column]:
    return [encoded(n, df.schema[n].dataType) for n in names]


def key_hash(cols: Sequence[Column | str], seed: int = 0, family: str = "xx64") -> Column:
    """BIGINT hash of a key. Each seed is an independent function.

    xx64 takes any key. modular takes one integer key and is a*key+b, so another engine can replay it; seed 0 is the key itself.
    """
    columns = [F.col(c) if isinstance(c, str) else c for c in cols]
    if family == "xx64":
        return F.xxhash64(F.lit(seed), *columns)
    if family == "modular":
        if len(columns) != 1:
            raise ValueError("the modular family takes one integer key")
        a, b = modular_coefficients(seed)
        return columns[0].cast("long") * F.lit(a).cast("long") + F.lit(b).cast("long")
    raise ValueError(f"unknown hash family {family!r}; known: {', '.join(FAMILIES)}")


def modular_coefficients(seed: int) -> tuple[int, int]:
    """Multiplier and offset of the modular function of a seed; small, so keys up to 2**50 don't overflow."""
    return (1, 0) if seed == 0 else (2 * seed * 13 + 13, 5 * seed)


def bucket_of(cols: Sequence[Column | str], buckets: int, seed: int = 0, family: str = "xx64") -> Column:
    """Number from 0 to buckets - 1."""
    return F.pmod(key_hash(cols, seed, family), F.lit(buckets).cast("long")).cast("int")
