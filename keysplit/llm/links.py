"""Pairs that share a hash key, verified exactly and counted without ever being listed.

Items carry one key for each of several hash tables. Items with an equal key in a table form a bucket. Buckets that hold the same
items as one of an earlier table are left out. A bucket is cut into blocks of bounded rows and bytes; each pair of
blocks is one unit of work. A unit compares its two blocks, skips pairs that already met in an earlier table, and
returns for each item its links and the smallest item of its component inside the unit. So a bucket of any size spreads over
many tasks, and the rows written are items, never pairs.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .shared import cut, discard

#: (payloads of one block, payloads of the other) -> boolean matrix of linked pairs
Verify = Callable[[list[bytes], list[bytes]], np.ndarray]

LINKS = T.StructType([T.StructField("item", T.LongType()), T.StructField("root", T.LongType()), T.StructField("links", T.LongType())])


def buckets_with_company(items: DataFrame, block_rows: int, block_bytes: int) -> DataFrame:
    """(tab, bucket, blocks) of buckets with two items or more, each set of items once, at its first table.

    items: item long, keys array<long>, size long (bytes of the payload).
    """
    spread = items.select("item", "size", F.posexplode("keys").alias("tab", "bucket"))
    found = (
        spread.groupBy("tab", "bucket")
        .agg(
            F.count("*").alias("n"),
            F.sum("size").alias("bytes"),
            F.expr("bit_xor(xxhash64(item))").alias("mark"),
            F.expr("bit_xor(xxhash64(item, 1))").alias("mark2"),
        )
        .where("n > 1")
    )
    once = found.groupBy("n", "bytes", "mark", "mark2").agg(F.min(F.struct("tab", "bucket")).alias("at"))
    blocks = F.greatest(F.ceil(F.col("n") / block_rows), F.ceil(F.col("bytes") / block_bytes)).cast("int")
    return once.select("at.tab", "at.bucket", blocks.alias("blocks"))


def members(items: DataFrame, buckets: DataFrame) -> DataFrame:
    """One row for each item of each of the given buckets."""
    spread = items.select("item", F.posexplode("keys").alias("tab", "bucket"))
    return spread.join(buckets, ["tab", "bucket"]).select("tab", "bucket", "blocks", "item")


def compare(rows: DataFrame, tables: int, verify: Verify) -> DataFrame:
    """(item, root, links) of every unit.

    rows: tab, bucket, blocks, item, copies (rows that the item stands for), keys, payload.
    """
    block = F.pmod(F.xxhash64("item", F.lit(11)), F.col("blocks").cast("long")).cast("int")
    units = (
        rows.withColumn("block", block)
        .withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
        .select(
            "tab",
            "bucket",
            F.least("block", "other").alias("low"),
            F.greatest("block", "other").alias("high"),
            "block",
            "item",
            "copies",
            "keys",
            "payload",
        )
    )
    unit = ["tab", "bucket", "low", "high"]
    dealt = units.repartition(*unit).sortWithinPartitions(*unit)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rest: pa.Table | None = None
        for batch in batches:
            table = pa.Table.from_batches([batch])
            if rest is not None and rest.num_rows:
                table = pa.concat_tables([rest, table]).combine_chunks()
            ends = _ends(table)
            if len(ends):
                yield from _units(table.slice(0, ends[-1]), ends, tables, verify)
                rest = table.slice(ends[-1])
            else:
                rest = table
        if rest is not None and rest.num_rows:
            rest = rest.combine_chunks()
            yield from _units(rest, np.append(_ends(rest), rest.num_rows), tables, verify)

    return dealt.mapInArrow(run, LINKS)


def _ends(table: pa.Table) -> np.ndarray:
    """Row numbers at which a new unit begins, without the first."""
    changed = np.zeros(max(table.num_rows - 1, 0), bool)
    for name in ("tab", "bucket", "low", "high"):
        column = table.column(name).to_numpy()
        changed |= column[1:] != column[:-1]
    return np.flatnonzero(changed) + 1


def _units(table: pa.Table, ends: np.ndarray, tables: int, verify: Verify) -> Iterator[pa.RecordBatch]:
    tab, low, high, block = (table.column(c).to_numpy() for c in ("tab", "low", "high", "block"))
    item, copies = table.column("item").to_numpy(), table.column("copies").to_numpy()
    keys = table.column("keys").combine_chunks()
    keys = (keys.chunk(0) if isinstance(keys, pa.ChunkedArray) else keys).flatten().to_numpy(zero_copy_only=False).reshape(-1, tables)
    payload = table.column("payload")
    out: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    first = 0
    for last in ends.tolist():
        rows = np.arange(first, last)
        if low[first] == high[first]:
            left = right = rows
        else:
            left, right = rows[block[first:last] == low[first]], rows[block[first:last] == high[first]]
        if len(left) and len(right) and len(rows) > 1:
            seen = np.zeros((len(left), len(right)), bool)
            if left is right:
                seen[np.arange(len(rows)), np.arange(len(rows))] = True
            for t in range(int(tab[first])):
                seen |= keys[left, t][:, None] == keys[right, t][None, :]
            if not seen.all():
                data = payload.slice(first, last - first).to_pylist()
                linked = verify([data[i - first] for i in left], [data[i - first] for i in right]) & ~seen
                if linked.any():
                    out.append(_counted(item, copies, left, right, linked))
        first = last
    if out:
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c).astype(np.int64)) for c in zip(*out)], schema=pa.schema([("item", pa.int64()), ("root", pa.int64()), ("links", pa.int64())]))


def _counted(item, copies, left, right, linked) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Items with links in this unit, the smallest item each can reach in it, and the rows each links to."""
    if left is right:
        names, links = item[left], linked @ copies[left]
        near, far = names.copy(), names.copy()
    else:
        names = np.concatenate((item[left], item[right]))
        links = np.concatenate((linked @ copies[right], linked.T @ copies[left]))
        near, far = item[left].copy(), item[right].copy()
    most = np.iinfo(np.int64).max
    while True:
        new_near = np.minimum(near, np.where(linked, far[None, :], most).min(axis=1))
        new_far = np.minimum(far, np.where(linked, new_near[:, None], most).min(axis=0))
        if left is right:
            new_near = new_far = np.minimum(new_near, new_far)
        if (new_near == near).all() and (new_far == far).all():
            break
        near, far = new_near, new_far
    root = near if left is right else np.concatenate((near, far))
    held = links > 0
    return names[held], root[held], links[held]


def _with_least(rows: DataFrame, size: int, most_hot: int = 500) -> tuple[DataFrame, DataFrame]:
    """(a, b, m): m is the least b of each a; and the written table of these, to be discarded. An a with a large share of the rows is joined by broadcast, so its rows stay spread.

    At most `most_hot` values of a can have more than a `most_hot`-th of the `size` rows, which bounds the broadcast.
    """
    limit = max(256, size // most_hot)
    least = cut(rows.groupBy("a").agg(F.min("b").alias("m"), F.count("*").alias("n")))
    over = least.where(F.col("n") > limit)
    if over.isEmpty():
        return rows.join(least.select("a", "m"), "a"), least
    hot = F.broadcast(over.select("a", "m").limit(most_hot + 1))
    rare = least.where(F.col("n") <= limit).select("a", "m")
    return rows.join(hot, "a").unionByName(rows.join(F.broadcast(hot.select("a")), "a", "left_anti").join(rare, "a")), least


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(item, component): for every item on an edge (item, root), the smallest item that edges connect it to.

    Alternates two steps over the edges: each item hands its smallest neighbour to its larger neighbours, then
    to its smaller ones and itself. Every round ends in a written table, of which the last is kept; the edges stop changing when each
    points from an item to the smallest of its component. Tables within a round are written too, since the driver holds the plan of
    every query: a round in one query would repeat the first step wherever the second reads it.
    """
    edges = cut(edges.where("item <> root").select(F.greatest("item", "root").alias("a"), F.least("item", "root").alias("b")).distinct())
    state = None
    size = edges.count()
    for _ in range(most_rounds):
        both = edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        found, least = _with_least(both, 2 * size)
        large = cut(found.where("b > a").select(F.col("b").alias("a"), F.least("m", "a").alias("b")))
        before = [edges, least]
        low, least = _with_least(large, size)
        small = low.select(F.when(F.col("b") == F.col("m"), F.col("a")).otherwise(F.col("b")).alias("a"), F.col("m").alias("b"))
        edges = cut(small.distinct())
        discard(*before, large, least)
        now = edges.agg(F.count("*"), F.expr("bit_xor(xxhash64(a, b))"), F.expr("bit_xor(xxhash64(b, a, 1))")).first()
        if now == state:
            return edges.select(F.col("a").alias("item"), F.col("b").alias("component"))
        state, size = now, int(now[0])
    raise RuntimeError(f"components are still changing after {most_rounds} rounds")
