"""Byte-pair merging of many short words at once, on flat arrays.

In each round every unfinished word merges its best pair; finished words leave. With `leftmost` that is one place at a time, best first
and leftmost first. Without, all places of the pair merge at once, which is the same as long as a pair that holds a
merged symbol ranks after the merge that made it.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np

NONE = np.iinfo(np.int32).max
_A, _B = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


class PairTable:
    """Constant-time lookup of 64-bit keys: one slot by a hash, a second by another, a sorted rest for the few left over."""

    def __init__(self, keys: np.ndarray, values: np.ndarray, spare: int = 8) -> None:
        keys = keys.astype(np.uint64)
        self.bits = max(4, int(len(keys) * spare).bit_length())
        self.tables = []
        for factor in (_A, _B):
            slot = (keys * factor) >> np.uint64(64 - self.bits)
            held, value = np.full(1 << self.bits, np.iinfo(np.uint64).max, np.uint64), np.full(1 << self.bits, NONE, np.int32)
            _, first = np.unique(slot, return_index=True)
            held[slot[first]], value[slot[first]] = keys[first], values[first]
            self.tables.append((factor, held, value))
            left = np.ones(len(keys), bool)
            left[first] = False
            keys, values = keys[left], values[left]
        order = np.argsort(keys)
        self.rest = keys[order], values[order]

    def __call__(self, keys: np.ndarray) -> np.ndarray:
        keys = keys.astype(np.uint64)
        out = np.full(len(keys), NONE, np.int32)
        for factor, held, value in self.tables:
            slot = (keys * factor) >> np.uint64(64 - self.bits)
            hit = held[slot] == keys
            out[hit] = value[slot[hit]]
        if len(self.rest[0]):
            at = np.minimum(np.searchsorted(self.rest[0], keys), len(self.rest[0]) - 1)
            hit = self.rest[0][at] == keys
            out[hit] = self.rest[1][at[hit]]
        return out


#: (left symbols, right symbols) -> rank of each pair, NONE if it can't merge
Ranks = Callable[[np.ndarray, np.ndarray], np.ndarray]


def merge(symbols: np.ndarray, offsets: np.ndarray, ranks: Ranks, merged: Callable[[np.ndarray, np.ndarray, np.ndarray], np.ndarray], leftmost: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Final symbols of all words and their offsets. merged(left, right, rank) gives the new symbols."""
    n = len(offsets) - 1
    sizes = np.diff(offsets)
    name = np.flatnonzero(sizes > 0)
    sizes = sizes[name]
    row = np.repeat(np.arange(len(name)), sizes)
    rank = np.full(len(symbols), NONE, np.int32)
    if len(symbols) > 1:
        same = np.flatnonzero(row[:-1] == row[1:])
        rank[same] = ranks(symbols[same], symbols[same + 1])
    done_symbols, done_sizes = [], []
    while len(name):
        starts = np.concatenate(([0], np.cumsum(sizes)[:-1]))
        best = np.minimum.reduceat(rank, starts)
        over = best == NONE
        if over.any():
            gone = np.repeat(over, sizes)
            done_symbols.append((name[over], symbols[gone]))
            done_sizes.append(sizes[over])
            stay = ~gone
            symbols, rank, name, sizes, best = symbols[stay], rank[stay], name[~over], sizes[~over], best[~over]
            if not len(name):
                break
            starts = np.concatenate(([0], np.cumsum(sizes)[:-1]))
        row = np.repeat(np.arange(len(name)), sizes)
        here = rank == best[row]
        at = np.flatnonzero(here)
        if leftmost:
            of = row[at]
            at = at[np.concatenate(([True], of[1:] != of[:-1]))]
        elif (here[1:] & here[:-1]).any():  # overlapping places, as in aaa: every second one of a run
            run = np.concatenate(([0], np.cumsum(np.diff(at) != 1)))
            first = np.concatenate(([0], np.flatnonzero(np.diff(run)) + 1))
            at = at[(np.arange(len(at)) - first[run]) % 2 == 0]
        symbols[at] = merged(symbols[at], symbols[at + 1], rank[at])
        keep = np.ones(len(symbols), bool)
        keep[at + 1] = False
        new = np.cumsum(keep) - 1
        sizes = sizes - np.bincount(row[at], minlength=len(name))
        changed = new[at]
        symbols, rank, row = symbols[keep], rank[keep], row[keep]
        look = np.concatenate((changed, changed[changed > 0] - 1))
        rank[look] = NONE
        look = look[look + 1 < len(row)]
        look = look[row[look] == row[look + 1]]
        rank[look] = ranks(symbols[look], symbols[look + 1])
    out_sizes = np.zeros(n, np.int64)
    for (names, _), s in zip(done_symbols, done_sizes):
        out_sizes[names] = s
    ends = np.concatenate(([0], np.cumsum(out_sizes)))
    out = np.zeros(int(ends[-1]), symbols.dtype)
    for (names, held), s in zip(done_symbols, done_sizes):
        base = np.concatenate(([0], np.cumsum(s)[:-1]))
        out[np.arange(len(held)) + np.repeat(ends[names] - base, s)] = held
    return out, ends
