"""Embedding near-dedup: iterative quantisation, multi-index Hamming tables, rerank with the original vectors.

Rotations are learned on a bounded sample so that the signs of the rotated principal components make balanced codes. Codes are cut
into short substrings, one hash table each; vectors that agree in a whole substring are candidates, so every pair
within `tables - 1` bits over all codes is found for sure. How long substrings are, and whether codes are taken about the mean (more balanced) or about
the origin (blind to no common direction), is chosen by the recall that the tables have on pairs of the sample at the threshold; if
none reaches the target, all vectors of a label meet. Candidates link if their labels are equal and their cosine in double precision reaches the
threshold.

Rows with a null vec_id, a null label or an unusable vector (null, empty, zero, with a null or non-finite component) link with nothing, as do vectors of
different lengths. Rows that repeat a vec_id are vectors of their own.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import links as lk
from . import text as tx
from .shared import cut, discard

BLOCK_ROWS, BLOCK_BYTES = 1024, 8_000_000
TABLES, WIDTHS = 32, (16, 12, 10, 8, 6)


def learn_rotation(sample: np.ndarray, bits: int, centred: bool = True, rounds: int = 25, seed: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """(mean, projection): principal components times the rotation that brings them nearest to the corners of a cube."""
    mean = sample.mean(axis=0) if centred else np.zeros(sample.shape[1])
    _, axes = np.linalg.eigh((sample - mean).T @ (sample - mean))
    axes = axes[:, ::-1][:, :bits]
    flat = (sample - mean) @ axes
    turn, _ = np.linalg.qr(np.random.default_rng(seed).normal(size=(axes.shape[1],) * 2))
    for _ in range(rounds):
        u, _, vt = np.linalg.svd(np.where(flat @ turn >= 0, 1.0, -1.0).T @ flat)
        turn = (u @ vt).T
    return mean, axes @ turn


@dataclass(frozen=True)
class Coder:
    """Keys of `TABLES` hash tables for vectors of one length; with a width of 0 all vectors have the same keys."""

    mean: np.ndarray
    projection: np.ndarray  # one column for each bit
    width: int

    def keys(self, vectors: np.ndarray, labels: np.ndarray) -> np.ndarray:
        """(n, tables) hashes of the table's number, the label, the vectors' length and a substring of the code."""
        base = tx.mix(labels.astype(np.int64).view(np.uint64) + np.uint64(1)) + tx.mix(np.array([vectors.shape[1]], np.uint64))
        out = np.empty((len(vectors), TABLES), np.uint64)
        bits = (vectors @ self.projection >= self.mean @ self.projection).reshape(len(vectors), TABLES, self.width) if self.width else None
        for t in range(TABLES):
            code = bits[:, t] @ (np.uint64(1) << np.arange(self.width, dtype=np.uint64)) if self.width else np.uint64(0)
            out[:, t] = tx.mix(tx.mix(base + np.uint64(t)) ^ code)
        return out.view(np.int64)

    def meet(self, a: np.ndarray, b: np.ndarray) -> float:
        """Share of the pairs (a[i], b[i]) that agree in a table."""
        none = np.zeros(len(a), np.int64)
        return float((self.keys(a, none) == self.keys(b, none)).any(axis=1).mean()) if len(a) else 1.0


def units(x: np.ndarray) -> np.ndarray:
    """Vectors of length one; scaled by their largest component first, so that squares neither vanish nor overflow."""
    most = np.abs(x).max(axis=1, keepdims=True)
    x = x / np.where(most > 0, most, 1)
    norm = np.linalg.norm(x, axis=1, keepdims=True)
    return x / np.where(norm > 0, norm, 1)


def by_length(column: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(row numbers, unit vectors) of the usable rows of a list column, for each length of vector."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    ends = column.offsets.to_numpy().astype(np.int64)
    values = pc.fill_null(column.values.cast(pa.float64()), float("nan")).to_numpy(zero_copy_only=False)
    sizes = np.where(column.is_valid().to_numpy(zero_copy_only=False), np.diff(ends), 0)
    for size in np.unique(sizes[sizes > 0]).tolist():
        rows = np.flatnonzero(sizes == size)
        x = values[ends[rows][:, None] + np.arange(size)]
        good = np.isfinite(x).all(axis=1) & (x != 0).any(axis=1)
        if good.any():
            yield rows[good], units(x[good])


def near_pairs(x: np.ndarray, threshold: float, most: int = 4000, seed: int = 7) -> list[tuple[np.ndarray, np.ndarray]]:
    """Pairs to measure recall on: sample vectors with others made at the threshold, and with sample vectors little above it."""
    rng = np.random.default_rng(seed)
    a = x[rng.integers(0, len(x), most)]
    side = rng.normal(size=a.shape)
    side -= (side * a).sum(axis=1, keepdims=True) * a
    norm = np.linalg.norm(side, axis=1, keepdims=True)
    made = (a, threshold * a + np.sqrt(max(0, 1 - threshold**2)) * side / np.where(norm > 0, norm, 1)) if x.shape[1] > 1 else (a, a)
    first, second = [], []
    for at in range(0, len(x), 512):
        i, j = np.nonzero(np.abs(x[at : at + 512] @ x.T - (1 + threshold) / 2) <= (1 - threshold) / 2)
        keep = i + at < j
        first.append(i[keep] + at)
        second.append(j[keep])
    first, second = np.concatenate(first), np.concatenate(second)
    some = rng.permutation(len(first))[:most]
    return [made, (x[first[some]], x[second[some]])]


def learn(x: np.ndarray, threshold: float, target: float = 0.95, bits: int = 64) -> Coder:
    """The coder of the fewest candidates among those whose tables find `target` of the pairs at the threshold."""
    size = x.shape[1]
    pairs = near_pairs(x, threshold)
    rng = np.random.default_rng(11)
    any_two = x[rng.integers(0, len(x), 20_000)], x[rng.integers(0, len(x), 20_000)]
    best: tuple[float, Coder] | None = None
    for centred in (True, False):
        made: list[np.ndarray] = []
        mean = x.mean(axis=0) if centred else np.zeros(size)
        while sum(p.shape[1] for p in made) < TABLES * WIDTHS[0]:
            made.append(learn_rotation(x, min(bits, size), centred, seed=len(made))[1])
            if len(made) >= 16 and size < 32:  # short vectors: the rest by random directions
                made.append(rng.normal(size=(size, TABLES * WIDTHS[0])))
        projection = np.concatenate(made, axis=1)
        for width in WIDTHS:
            coder = Coder(mean, projection[:, : TABLES * width], width)
            if min(coder.meet(a, b) for a, b in pairs) >= target:
                share = coder.meet(*any_two)
                if best is None or share < best[0]:
                    best = share, coder
                break
    return best[1] if best else Coder(np.zeros(size), np.zeros((size, 0)), 0)


def fit(vectors: DataFrame, threshold: float, rows: int = 4_000) -> dict[int, Coder]:
    """A coder for each length of vector among at most `rows` usable vectors, in the order of a key hash."""
    some = vectors.where("vec_id is not null and embedding is not null").select("embedding", F.xxhash64("vec_id").alias("place"), "vec_id").orderBy("place", "vec_id").limit(rows)
    found = some.select("embedding").toArrow().column(0)
    return {x.shape[1]: learn(x, threshold) for _, x in by_length(found)}


def cosine_links(threshold: float) -> lk.Verify:
    """Payloads are a label and a unit vector."""

    def verify(left: list[bytes], right: list[bytes]) -> np.ndarray:
        linked = np.zeros((len(left), len(right)), bool)
        for size in {len(p) for p in left} & {len(p) for p in right}:
            at, to = ([i for i, p in enumerate(x) if len(p) == size] for x in (left, right))
            a, b = (np.frombuffer(b"".join(x[i] for i in k), np.float64).reshape(len(k), -1) for x, k in ((left, at), (right, to)))
            same = a[:, 0].view(np.int64)[:, None] == b[:, 0].view(np.int64)[None, :]
            linked[np.ix_(at, to)] = same & (a[:, 1:] @ b[:, 1:].T >= threshold)
        return linked

    return verify


def similar(vectors: DataFrame, threshold: float = 0.93) -> DataFrame:
    """vec_id, n_links, component_id, kept of every row. A row that can't link is its own component and is kept."""
    coders = fit(vectors, threshold)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n = batch.num_rows
            keys, data = np.zeros((n, TABLES), np.int64), [None] * n
            able = batch.column(0).is_valid().to_numpy(zero_copy_only=False) & batch.column(1).is_valid().to_numpy(zero_copy_only=False)
            label = batch.column(1).fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
            for rows, x in by_length(batch.column(2)):
                x, rows = x[able[rows]], rows[able[rows]]
                size = x.shape[1]
                coder = coders.get(size) or Coder(np.zeros(size), np.random.default_rng(size).normal(size=(size, TABLES * 8)), 8)
                keys[rows] = coder.keys(x, label[rows])
                for i, held in zip(rows.tolist(), np.concatenate((label[rows].view(np.float64)[:, None], x), axis=1)):
                    data[i] = held.tobytes()
            lists = pa.ListArray.from_arrays(np.arange(0, keys.size + 1, TABLES, dtype=np.int32), pa.array(keys.ravel()))
            yield pa.RecordBatch.from_arrays([batch.column(0), lists, pa.array(data, pa.binary())], ["vec_id", "keys", "payload"])

    given = vectors.select(F.col("vec_id").cast("long"), F.col("label").cast("long"), F.col("embedding").cast("array<double>"))
    coded = cut(given.mapInArrow(run, "vec_id long, keys array<long>, payload binary"))
    # equal vectors of a label count as copies of the one with the smallest id
    items = cut(
        coded.where("payload is not null")
        .groupBy("payload")
        .agg(F.min("vec_id").alias("item"), F.count("*").alias("copies"), F.first("keys").alias("keys"))
        .withColumn("size", F.octet_length("payload").cast("long"))
    )
    parts = items.groupBy("item").agg(F.count("*").alias("n")).where("n > 1").limit(1).count()
    if parts:  # rows that repeat a vec_id with other vectors: items need names of their own
        items = cut(items.withColumn("item", F.struct("item", F.monotonically_increasing_id().alias("row"))).transform(_renamed))
    else:
        items = items.withColumn("name", F.col("item"))
    met = cut(lk.members(items, cut(lk.buckets_with_company(items, BLOCK_ROWS, BLOCK_BYTES))))
    found = cut(lk.compare(met.join(items.select("item", "copies", "keys", "payload"), "item"), TABLES, cosine_links(threshold)))
    discard(met)
    links = found.groupBy("item").agg(F.sum("links").alias("links"))
    joined = items.select("payload", "item", "name", "copies").join(links, "item", "left").join(lk.components(found.select("item", "root")), "item", "left")
    # components are called by the smallest vec_id in them
    group = F.coalesce("component", "item")
    smallest = joined.groupBy(group.alias("group")).agg(F.min("name").alias("component_id"))
    named = joined.withColumn("group", group).join(smallest, "group").select("payload", "component_id", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"))
    out = coded.select("vec_id", "payload").join(named, "payload", "left").select(
        "vec_id",
        F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"),
        F.coalesce("component_id", "vec_id").alias("component_id"),
    )
    return out.withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)))


def _renamed(items: DataFrame) -> DataFrame:
    """item: a number of its own for each item; name: the vec_id that it had."""
    return items.select("payload", F.col("item.row").alias("item"), F.col("item.item").alias("name"), "copies", "keys", "size")
