"""Toxicity: a linear classifier over character n-grams scaled by naive Bayes log-count ratios.

Presence of an n-gram, known by a 64-bit key, is a feature; its value is the log ratio of the smoothed rates at which toxic and
clean training texts hold it. A logistic regression over these values gives the score. Every text is scored
whole. A null text counts as empty; an empty text gets the score of the intercept.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import text as tx
from .shared import release_memory

SLOT_BITS = 20  # a first sieve of positions; keys decide
COUNT_BITS = 24  # upper bounds of counts in training
SIZES = (3, 4, 5, 6, 7)


@dataclass(frozen=True)
class ToxicityModel:
    keys: np.ndarray  # sorted 64-bit keys of the kept features
    sieve: np.ndarray  # whether a kept key begins with these SLOT_BITS bits
    weights: np.ndarray  # weight times log-count ratio of each kept feature
    intercept: float


def ngram_keys(points: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
    """For each n, the 64-bit key of the n-gram that begins at each position. ASCII case is ignored."""
    c = points.astype(np.uint64)
    c += np.where((c >= 65) & (c <= 90), np.uint64(32), np.uint64(0))
    h = c.copy()
    for n in range(2, max(SIZES) + 1):
        if len(c) < n:
            return
        h = h[:-1] * np.uint64(0xD6E8FEB86659FD93) + c[n - 1 :]
        if n in SIZES:
            mixed = (h + np.uint64(n)) * np.uint64(0xBF58476D1CE4E5B9)
            mixed ^= mixed >> np.uint64(32)
            yield n, mixed * np.uint64(0x94D049BB133111EB)


def _sieve(keys: np.ndarray) -> np.ndarray:
    sieve = np.zeros(1 << SLOT_BITS, bool)
    sieve[keys >> np.uint64(64 - SLOT_BITS)] = True
    return sieve


def features_of(points: np.ndarray, offsets: np.ndarray, keys: np.ndarray, sieve: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (row, number of the kept feature) pairs. A position counts only if its whole key is a kept one."""
    found = [np.zeros(0, np.int64)]
    for n, each in ngram_keys(points) if len(keys) else ():
        at = np.flatnonzero(sieve[each >> np.uint64(64 - SLOT_BITS)])
        number = np.minimum(np.searchsorted(keys, each[at]), len(keys) - 1)
        same = keys[number] == each[at]
        at, number = at[same], number[same]
        row = np.searchsorted(offsets, at, "right") - 1
        inside = at + n <= offsets[row + 1]
        found.append((row[inside] << 32) | number[inside])
    pairs = tx.distinct(np.concatenate(found))
    return pairs >> 32, pairs & 0xFFFFFFFF


def _row_keys(texts: list[str]) -> Iterator[np.ndarray]:
    """The distinct keys of each text."""
    for text in texts:
        points, _ = _points([text])
        yield tx.distinct(np.concatenate([np.zeros(0, np.uint64), *(tx.distinct(k) for _, k in ngram_keys(points))]))


def _ratio_and_strength(toxic: np.ndarray, clean: np.ndarray, n1: float, n0: float, alpha: float) -> tuple[np.ndarray, np.ndarray]:
    ratio = np.log((toxic + alpha) / (n1 + 2 * alpha)) - np.log((clean + alpha) / (n0 + 2 * alpha))
    return ratio, np.abs(ratio) / np.sqrt(1 / (toxic + alpha) + 1 / (clean + alpha))


def _least(own: float, other: float, alpha: float, least_ratio: float, least_strength: float) -> int:
    """The smallest count in one label's texts, of which there are `own`, at which some count in the others' makes a feature of this label."""
    counts = np.arange(other + 1)
    for k in range(int(own) + 1):
        ratio, strength = _ratio_and_strength(np.float64(k), counts, own, other, alpha)
        if ((ratio >= least_ratio) & (strength >= least_strength)).any():
            return k
    return int(own) + 1


def _counts(sample: list[tuple[str, int]], y: np.ndarray, n1: float, n0: float, alpha: float, least_ratio: float, least_strength: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sorted keys and in how many toxic and clean texts they occur, of all keys that can become features.

    A first pass counts slots, which bound the counts of their keys from above. The second pass counts, one by one, the keys of all
    slots whose count of a label is as high as that of the rarest possible feature.
    """
    shift = np.uint64(64 - COUNT_BITS)
    most = np.iinfo(np.uint8).max
    slots = np.zeros((2, 1 << COUNT_BITS), np.uint8)
    for (text, _), label in zip(sample, y.astype(int)):
        for keys in _row_keys([text]):
            slot = tx.distinct(keys >> shift)
            slots[label, slot] += slots[label, slot] < most
    least = [_least(n0, n1, alpha, least_ratio, least_strength), _least(n1, n0, alpha, least_ratio, least_strength)]
    able = (slots[0] >= min(least[0], most)) | (slots[1] >= min(least[1], most))
    del slots
    keys, counts = np.zeros(0, np.uint64), np.zeros((2, 0), np.int32)
    waiting: list[list[np.ndarray]] = [[], []]
    held = 0
    for number, ((text, _), label) in enumerate(zip(sample, y.astype(int))):
        for found in _row_keys([text]):
            waiting[label].append(found[able[found >> shift]])
            held += len(waiting[label][-1])
        if held > 1 << 20 or number == len(sample) - 1:
            parts = [np.unique(np.concatenate([np.zeros(0, np.uint64), *w]), return_counts=True) for w in waiting]
            union = tx.distinct(np.concatenate((keys, parts[0][0], parts[1][0])))
            total = np.zeros((2, len(union)), np.int32)
            total[:, np.searchsorted(union, keys)] = counts
            for k in (0, 1):
                total[k, np.searchsorted(union, parts[k][0])] += parts[k][1].astype(np.int32)
            keys, counts, waiting, held = union, total, [[], []], 0
    return keys, counts[1], counts[0]


def train(sample: list[tuple[str, int]], features: int = 4096, alpha: float = 1.0, least_ratio: float = 2.0, least_strength: float = 3.5, ridge: float = 1e-3, rate_of_steps: float = 0.01, steps: int = 200) -> ToxicityModel:
    """Fits the model to (text, label) pairs; labels of one kind only give the constant score of their smoothed rate."""
    y = np.array([label for _, label in sample], np.float64)
    rate = (y.sum() + 1) / (len(y) + 2)
    if not 0 < y.sum() < len(y):
        none = np.zeros(0, np.uint64)
        return ToxicityModel(none, _sieve(none), np.zeros(0), float(np.log(rate / (1 - rate))))
    n1, n0 = y.sum(), len(y) - y.sum()
    keys, toxic, clean = _counts(sample, y, n1, n0, alpha, least_ratio, least_strength)
    ratio, strength = _ratio_and_strength(toxic, clean, n1, n0, alpha)
    strength[(np.abs(ratio) < least_ratio) | (strength < least_strength)] = 0
    kept = np.sort(np.argsort(-strength, kind="stable")[:features])
    kept = kept[strength[kept] > 0]
    keys, ratio = keys[kept], ratio[kept]
    sieve = _sieve(keys)
    rows, cols, base = [], [], 0
    for texts, _ in _blocks(sample):
        r, c = features_of(*_points(texts), keys, sieve)
        rows.append(r + base)
        cols.append(c)
        base += len(texts)
    row, col = np.concatenate(rows), np.concatenate(cols)
    x = ratio[col]
    w, b = np.zeros(len(kept)), float(np.log(rate / (1 - rate)))
    m, v, mb, vb = np.zeros_like(w), np.zeros_like(w), 0.0, 0.0
    for t in range(1, steps + 1):  # Adam on the full sample, with a step that falls to zero
        p = _sigmoid(b + np.bincount(row, x * w[col], len(y)))
        e = (p - y) / len(y)
        g, gb = np.bincount(col, x * e[row], len(w)) + ridge * w, e.sum()
        m, v = 0.9 * m + 0.1 * g, 0.99 * v + 0.01 * g * g
        mb, vb = 0.9 * mb + 0.1 * gb, 0.99 * vb + 0.01 * gb * gb
        step = rate_of_steps * (1 - (t - 1) / steps) * np.sqrt(1 - 0.99**t) / (1 - 0.9**t)
        w -= step * m / (np.sqrt(v) + 1e-8)
        b -= step * mb / (np.sqrt(vb) + 1e-8)
    return ToxicityModel(keys, sieve, w * ratio, float(b))


def _sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


def _points(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    return tx.code_points(*tx.text_bytes(pa.array(texts, pa.large_string())))


def _blocks(sample: list[tuple[str, int]], rows: int = 50) -> Iterator[tuple[list[str], np.ndarray]]:
    for k in range(0, len(sample), rows):
        part = sample[k : k + rows]
        yield [t for t, _ in part], np.array([y for _, y in part])


def scores(column: pa.Array, model: ToxicityModel) -> np.ndarray:
    """Probability that each text of an Arrow string column is toxic."""
    flat, offsets = tx.text_bytes(column)
    logit = np.full(len(offsets) - 1, model.intercept)
    for first, last in tx.row_chunks(offsets):
        part = tx.code_points(flat[offsets[first] : offsets[last]], offsets[first : last + 1] - offsets[first])
        row, feature = features_of(*part, model.keys, model.sieve)
        logit[first:last] += np.bincount(row, model.weights[feature], last - first)
    return _sigmoid(logit)


def fit(docs: DataFrame, labels: DataFrame, rows: int = 6000, max_bytes: int = 24_000_000) -> ToxicityModel:
    """Trains on at most `rows` labelled texts and `max_bytes` bytes with crc32(doc_id) mod 5 other than 0, none over a 64th of these bytes."""
    model = train(tx.labelled_sample(docs, labels, "toxic", 5, 0, rows, max_bytes))
    release_memory()
    return model


def score(docs: DataFrame, model: ToxicityModel, key: str = "doc_id") -> DataFrame:
    """One row for each row of docs: the key, score and predicted (1 from 0.5 up)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            p = scores(batch.column(1), model)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(p), pa.array((p >= 0.5).astype(np.int32))], [key, "score", "predicted"])

    kind = docs.schema[key].dataType
    schema = T.StructType([T.StructField(key, kind), T.StructField("score", T.DoubleType()), T.StructField("predicted", T.IntegerType())])
    return docs.select(key, "text").mapInArrow(run, schema)


def keep_clean(docs: DataFrame, model: ToxicityModel, threshold: float = 0.5) -> DataFrame:
    """The rows of docs, all columns kept, whose text scores below the threshold. One pass, no shuffle."""
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array(scores(batch.column(at), model) < threshold))

    return docs.mapInArrow(run, docs.schema)


def op_rows(docs: DataFrame, labels: DataFrame) -> DataFrame:
    scored = score(docs, fit(docs, labels))
    return scored.select("doc_id", (tx.remainder(F.col("doc_id"), 5) == 0).alias("held_out"), "score", "predicted")
