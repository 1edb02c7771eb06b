"""Balanced split and merge trees in exact integer arithmetic."""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import Column
from pyspark.sql import functions as F


def pieces(volume: float, workspace: float, fill: float = 1.0) -> int:
    """Parts of at most one (filled) workspace that a volume makes; at least one."""
    if workspace <= 0 or not 0 < fill:
        raise ValueError("a workspace and a fill factor are positive")
    return max(1, int((volume - 1) // (workspace * fill)) + 1)


def levels(fanout: int, leaves: int) -> int:
    """Least number of levels whose tree has room for the leaves."""
    level, room = 0, 1
    while room < leaves:
        level, room = level + 1, room * fanout
    return level


def height(fanout: int, leaves: int) -> Fraction:
    """Mean depth of the leaves: how often a byte passes through the tree."""
    if leaves <= 1:
        return Fraction(0)
    if fanout < 2:
        raise ValueError("a tree needs a fan-out of two or more")
    if leaves <= fanout:
        return Fraction(1)
    level = levels(fanout, leaves)
    return level - Fraction((fanout**level - leaves) // (fanout - 1), leaves)


def leaf_depths(fanout: int, leaves: int) -> list[int]:
    """Depth of each leaf, the shallow ones first."""
    level = max(levels(fanout, leaves), 1)
    shallow = (fanout**level - leaves) // (fanout - 1) if leaves > fanout else 0
    return [level - 1] * shallow + [level] * (leaves - shallow)


def height_col(fanout: Column, leaves: Column, most: int = 40) -> Column:
    """`height` as a column of doubles."""
    f, k = fanout.cast("long"), leaves.cast("long")
    start = F.struct(F.lit(0).cast("long").alias("level"), F.lit(1).cast("long").alias("room"))
    grown = F.aggregate(
        F.sequence(F.lit(1), F.lit(most)),
        start,
        lambda s, _: F.when(s["room"] < k, F.struct((s["level"] + 1).alias("level"), (s["room"] * f).alias("room"))).otherwise(s),
    )
    deep = grown["level"] - F.floor((grown["room"] - k) / (f - 1)) / k
    return F.when(k <= 1, F.lit(0.0)).when(k <= f, F.lit(1.0)).otherwise(deep.cast("double"))
