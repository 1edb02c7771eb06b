"""N-gram Jaccard join: MinHash bands find candidates, the full sets of word n-grams decide.

Words are runs without ASCII white space, ASCII case ignored; the n-grams are five consecutive words, and a text of one to four
words has one n-gram of all its words. Two texts link if the Jaccard similarity of their n-gram sets reaches the
threshold. Texts without a word link with nothing. Texts with equal n-grams form a class, of which only one member is compared.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.bitfilter import MAX_BITS, apply_filter, build_filter
from . import links as lk
from . import text as tx
from .shared import cut, discard

BLOCK_ROWS, BLOCK_BYTES = 256, 8_000_000


def choose_bands(threshold: float = 0.8, recall: float = 0.9999, hashes: int = 128) -> tuple[int, int]:
    """(bands, rows) with the most rows whose bands fit in `hashes` and find a pair at the threshold with the given chance."""
    for rows in range(hashes, 0, -1):
        bands = hashes // rows
        if 1 - (1 - threshold**rows) ** bands >= recall:
            while bands > 1 and 1 - (1 - threshold**rows) ** (bands - 1) >= recall:
                bands -= 1
            return bands, rows
    raise ValueError("no number of bands reaches this recall with so few hashes")


def signatures(column: pa.Array, bands: int, rows: int, width: int) -> tuple[np.ndarray, ...]:
    """Band keys, two fingerprints of the n-grams with their counts, and their number, for each text."""
    flat, offsets = tx.text_bytes(column)
    n = len(offsets) - 1
    keys, marks, number = np.zeros((n, bands), np.uint64), np.zeros((n, 2), np.uint64), np.zeros(n, np.int64)
    factors = tx.mix(np.arange(1, bands * rows + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)
    for first, last in tx.row_chunks(offsets, 1 << 19):
        part = offsets[first : last + 1]
        grams, ends = tx.shingles(*tx.word_hashes(flat[part[0] : part[-1]], part - part[0]), width)
        number[first:last] = np.diff(ends)
        some = np.flatnonzero(np.diff(ends)) + first
        if not len(some):
            continue
        at = ends[some - first]
        marks[some, 0] = np.add.reduceat(grams, at)
        marks[some, 1] = np.add.reduceat(tx.mix(grams ^ np.uint64(0x5851F42D4C957F2D)), at)
        for b in range(bands):
            key = np.full(len(some), b + 1, np.uint64)
            for f in factors[b * rows : (b + 1) * rows]:
                key = key * np.uint64(0xD6E8FEB86659FD93) + np.minimum.reduceat((grams * f) >> np.uint64(32), at)
            keys[some, b] = tx.mix(key)
    return keys.view(np.int64), marks.view(np.int64), number


def sketch(docs: DataFrame, bands: int, rows: int, width: int) -> DataFrame:
    """doc_id, mark, mark2, grams, keys of every row with a doc_id."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys, marks, number = signatures(batch.column(1), bands, rows, width)
            lists = pa.ListArray.from_arrays(np.arange(0, keys.size + 1, bands, dtype=np.int32), pa.array(keys.ravel()))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(marks[:, 0].copy()), pa.array(marks[:, 1].copy()), pa.array(number), lists], ["doc_id", "mark", "mark2", "grams", "keys"])

    schema = "doc_id long, mark long, mark2 long, grams long, keys array<long>"
    return docs.where("doc_id is not null").select(F.col("doc_id").cast("long"), "text").mapInArrow(run, schema)


def gram_sets(docs: DataFrame, width: int) -> DataFrame:
    """item, payload: the sorted distinct n-gram hashes of each text, eight bytes each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            flat, offsets = tx.text_bytes(batch.column(1))
            for first, last in tx.row_chunks(offsets, 1 << 19):
                part = offsets[first : last + 1]
                grams, ends = tx.shingles(*tx.word_hashes(flat[part[0] : part[-1]], part - part[0]), width)
                sets = [tx.distinct(grams[a:b]).tobytes() for a, b in zip(ends[:-1], ends[1:])]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(first, last - first), pa.array(sets, pa.binary())], ["item", "payload"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "item long, payload binary")


def jaccard_links(threshold: float) -> lk.Verify:
    """Compares every set of one block with every set of the other through products of 0/1 matrices, some columns at a time."""

    def verify(left: list[bytes], right: list[bytes]) -> np.ndarray:
        a, b = [np.frombuffer(x, np.uint64) for x in left], [np.frombuffer(x, np.uint64) for x in right]
        na, nb = np.array([len(x) for x in a]), np.array([len(x) for x in b])
        if len(a) == 1 or len(b) == 1:
            common = np.array([[int(_held(x, y).sum()) for y in b] for x in a])
        else:
            common = _common(a, b, na, nb)
        union = na[:, None] + nb[None, :] - common
        return common >= threshold * union - 1e-9

    return verify


def _held(values: np.ndarray, among: np.ndarray) -> np.ndarray:
    """Which of the sorted distinct values occur among the others."""
    if not len(values) or not len(among):
        return np.zeros(len(values), bool)
    among = np.sort(among)
    return among[np.minimum(np.searchsorted(among, values), len(among) - 1)] == values


def _common(a: list[np.ndarray], b: list[np.ndarray], na: np.ndarray, nb: np.ndarray, width: int = 4096) -> np.ndarray:
    flat_a, flat_b = np.concatenate(a), np.concatenate(b)
    shared = tx.distinct(flat_a)
    shared = shared[_held(shared, flat_b)]
    col_a, col_b = np.searchsorted(shared, flat_a), np.searchsorted(shared, flat_b)
    col_a, col_b = np.minimum(col_a, max(len(shared) - 1, 0)), np.minimum(col_b, max(len(shared) - 1, 0))
    total = np.zeros((len(a), len(b)), np.float64)
    if not len(shared):
        return total
    row_a, row_b = np.repeat(np.arange(len(a)), na), np.repeat(np.arange(len(b)), nb)
    in_a, in_b = shared[col_a] == flat_a, shared[col_b] == flat_b
    row_a, col_a, row_b, col_b = row_a[in_a], col_a[in_a], row_b[in_b], col_b[in_b]
    for at in range(0, len(shared), width):
        x, y = np.zeros((len(a), width), np.float32), np.zeros((len(b), width), np.float32)
        here = (col_a >= at) & (col_a < at + width)
        x[row_a[here], col_a[here] - at] = 1
        here = (col_b >= at) & (col_b < at + width)
        y[row_b[here], col_b[here] - at] = 1
        total += x @ y.T
    return total


def candidates(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """(doc_id, text) of a superset of the wanted ids: a bit vector of bounded size thins the scan, so texts are not shuffled.

    With too many ids for the largest vector, the exact semi-join does it.
    """
    texts = docs.where("doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    number = wanted.select(F.approx_count_distinct("doc_id")).first()[0]
    bits = _bits(number)
    if number > bits // 4:
        return texts.join(wanted.distinct(), "doc_id", "left_semi")
    return apply_filter(texts, "doc_id", build_filter(wanted, "doc_id", bits), bits)


def similar(docs: DataFrame, threshold: float = 0.8, recall: float = 0.9999, hashes: int = 128, width: int = 5) -> DataFrame:
    """doc_id, class_id (smallest doc_id that links connect it to), n_links (other documents linked directly), kept.

    doc_id names a document; a row without one has no class and no links and is kept.
    """
    bands, rows = choose_bands(threshold, recall, hashes)
    every = cut(sketch(docs, bands, rows, width))
    classes = cut(
        every.where("grams > 0")
        .groupBy("mark", "mark2", "grams")
        .agg(F.min("doc_id").alias("item"), F.count("*").alias("copies"), F.first("keys").alias("keys"))
        .withColumn("size", F.col("grams") * 8)
    )
    met = cut(lk.members(classes, cut(lk.buckets_with_company(classes, BLOCK_ROWS, BLOCK_BYTES))))
    sets = gram_sets(candidates(docs, met.select(F.col("item").alias("doc_id"))), width).dropDuplicates(["item"])
    rows_ = met.join(classes.select("item", "copies", "keys"), "item").join(sets, "item")
    found = cut(lk.compare(rows_, bands, jaccard_links(threshold)))
    discard(met)
    links = found.groupBy("item").agg(F.sum("links").alias("links"))
    joined = classes.select("mark", "mark2", "grams", "item", "copies").join(links, "item", "left").join(lk.components(found.select("item", "root")), "item", "left")
    named = joined.select(
        "mark",
        "mark2",
        "grams",
        F.coalesce("component", "item").alias("class_id"),
        (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"),
    )
    out = every.drop("keys").join(named, ["mark", "mark2", "grams"], "left").select(
        "doc_id",
        F.coalesce("class_id", "doc_id").alias("class_id"),
        F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"),
    )
    out = out.withColumn("kept", F.col("class_id") == F.col("doc_id"))
    nameless = docs.where("doc_id is null").select(
        F.lit(None).cast("long").alias("doc_id"),
        F.lit(None).cast("long").alias("class_id"),
        F.lit(None).cast("long").alias("n_links"),
        F.lit(True).alias("kept"),
    )
    return out.unionByName(nameless)


def keep_one(docs: DataFrame, threshold: float = 0.8) -> DataFrame:
    """The rows of docs, all columns kept, without all but the smallest doc_id of each class.

    Rows that repeat both doc_id and text count as one document; rows without a doc_id stay. Texts are hardly shuffled: one bit vector clears most rows
    that stay, another most rows that go, and only rows that pass both meet the exact list of ids.
    """
    found = similar(docs, threshold).where("doc_id is not null").select("doc_id", "kept")
    state = cut(found.groupBy("doc_id").agg(F.min("kept").alias("kept"), F.count("*").alias("copies")))
    touched, staying = state.where("not kept or copies > 1").select("doc_id"), state.where("kept").select("doc_id", "copies")
    number = touched.count()
    bits = _bits(number)
    if number > bits // 4:  # too many for the largest vector
        exact, sure = docs, None
    else:
        first = cut(build_filter(touched, "doc_id", bits))
        staying = cut(apply_filter(staying, "doc_id", first, bits))
        bits2 = _bits(staying.count())
        second = cut(build_filter(staying.select("doc_id"), "doc_id", bits2, (1,)))
        sure = apply_filter(docs, "doc_id", first, bits, keep="fail")
        exact = apply_filter(apply_filter(docs, "doc_id", first, bits), "doc_id", second, bits2, (1,))
    checked = exact.where("doc_id is not null").join(staying.withColumnRenamed("copies", "__copies"), "doc_id")
    single = checked.where("__copies = 1").select(*docs.columns)
    repeated = checked.where("__copies > 1").dropDuplicates(["doc_id", "text"]).select(*docs.columns)
    if sure is None:
        sure = docs.where("doc_id is null")
    return sure.unionByName(single).unionByName(repeated).select(*docs.columns)


def _bits(number: int) -> int:
    return min(MAX_BITS, max(1 << 16, 1 << (16 * number).bit_length()))
