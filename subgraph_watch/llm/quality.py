"""Operator 3, quality rules: a hashed n-gram logistic regression, calibrated and thresholded.

Features are hashed byte 3- and 4-grams, words, and word pairs (a word and itself again is one
pair, whatever the word). Each family's value is the mean weight of its n-grams in the text, so a
text's length doesn't matter. The model is fitted on a bounded sample of labelled rows, its margin
is turned into a probability on held-out rows, and all texts are scored whole, in Arrow batches.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F

from .common import narrow
from .textbatch import mix64, row_words, slabs, span_hash, views

BITS = 16
FAMILIES = ("byte3", "byte4", "word", "pair")
#: Labelled rows of each class that the model is fitted on, at most.
PER_CLASS = 1000
#: Bytes of a labelled text beyond which the model isn't fitted on it. All texts are scored, whatever their size.
FIT_BYTES = 1 << 18
#: A text is kept when it is good with at least this probability.
THRESHOLD = 0.5
_C = np.array([0x9E3779B1, 0x85EBCA77, 0xC2B2AE3D, 0x27D4EB2F], np.uint32)
_REPEAT = 0


def _grams(data, offsets, i: int, j: int) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray]]:
    """(family, buckets, segment starts, segment ends) of rows [i, j); segments leave out n-grams that cross rows."""
    lo = offsets[i : j + 1] - offsets[i]
    buf = data[offsets[i] : offsets[j]].astype(np.uint32)
    for family, n in ((0, 3), (1, 4)):
        if len(buf) >= n:
            h = buf[: len(buf) - n + 1] * _C[0]
            for k in range(1, n):
                h ^= buf[k : len(buf) - n + 1 + k] * _C[k] + (h >> np.uint32(7))
            h = (h * _C[2]) >> np.uint32(32 - BITS)
        else:
            h = np.zeros(0, np.uint32)
        yield family, h, np.minimum(lo[:-1], len(h)), np.maximum(np.minimum(lo[:-1], len(h)), lo[1:] - n + 1)
    raw, s, e, bounds = row_words(data, offsets, i, j)
    words = span_hash(raw, s, e)
    yield 2, (words >> np.uint64(64 - BITS)).astype(np.uint32), bounds[:-1], bounds[1:]
    pair = (mix64(words[:-1] * np.uint64(0x9E3779B97F4A7C15) + words[1:]) >> np.uint64(64 - BITS)).astype(np.uint32)
    pair[words[:-1] == words[1:]] = _REPEAT
    yield 3, pair, np.minimum(bounds[:-1], len(pair)), np.maximum(np.minimum(bounds[:-1], len(pair)), bounds[1:] - 1)


def _means(values: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    c = np.concatenate([[0.0], np.cumsum(values, dtype=np.float64)])
    return (c[ends] - c[starts]) / np.maximum(ends - starts, 1)


@dataclass
class QualityModel:
    weights: np.ndarray  # (families, 2 ** BITS)
    bias: float
    slope: float
    shift: float

    def probabilities(self, column) -> np.ndarray:
        """P(good) for each row; a text without words has no evidence and probability 0."""
        data, offsets = views(column)
        out = np.zeros(len(offsets) - 1)
        for i, j in slabs(offsets):
            z = np.full(j - i, self.bias)
            some = np.zeros(j - i, bool)
            for family, buckets, s, e in _grams(data, offsets, i, j):
                z += _means(self.weights[family][buckets], s, e)
                if family == 2:
                    some = e > s
            out[i:j] = np.where(some, 1 / (1 + np.exp(-np.clip(self.slope * z + self.shift, -50, 50))), 0.0)
        return out


def _matrix(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sparse rows as (row, feature, value); values of a family sum to 1 in a row."""
    data, offsets = views(pa.array(texts, pa.large_string()))
    rows, cols, vals = [], [], []
    for i, j in slabs(offsets):
        for family, buckets, s, e in _grams(data, offsets, i, j):
            lens = e - s
            owner = np.repeat(np.arange(i, j), lens)
            at = np.arange(int(lens.sum())) - np.repeat(np.cumsum(lens) - lens, lens) + np.repeat(s, lens)
            keys, counts = np.unique((owner.astype(np.int64) << (BITS + 2)) | (family << BITS) | buckets[at], return_counts=True)
            r = keys >> (BITS + 2)
            rows.append(r.astype(np.int32))
            cols.append((keys & ((1 << (BITS + 2)) - 1)).astype(np.int32))
            vals.append((counts / lens[r - i]).astype(np.float32))
    return np.concatenate(rows), np.concatenate(cols), np.concatenate(vals)


def _platt(z: np.ndarray, y: np.ndarray, weight: np.ndarray) -> tuple[float, float]:
    """Weighted fit of P = 1 / (1 + exp(-(a z + b))) with smoothed targets, by Newton steps."""
    pos, neg = weight[y == 1].sum(), weight[y == 0].sum()
    t = np.where(y == 1, (pos + 1) / (pos + 2), 1 / (neg + 2))
    a, b = 1.0, 0.0
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a * z + b, -50, 50)))
        g, h = weight * (p - t), weight * p * (1 - p) + 1e-9
        ga, gb, haa, hab, hbb = (g * z).sum() + 1e-3 * (a - 1), g.sum(), (h * z * z).sum() + 1e-3, (h * z).sum(), h.sum()
        det = haa * hbb - hab * hab
        da, db = (hbb * ga - hab * gb) / det, (haa * gb - hab * ga) / det
        step = min(1.0, 2.0 / max(abs(da), abs(db), 1e-9))
        a, b = a - step * da, b - step * db
        if abs(da) + abs(db) < 1e-8:
            break
    return (a, b) if a > 0 else (1.0, 0.0)


def fit(texts: list[str], labels: list[int], class_counts: dict[int, int] | None = None, epochs: int = 120, l2: float = 1e-6) -> QualityModel:
    """Fit on rows in the order given; every fourth is held out for the calibration.

    With rows of one class only, or none, the model answers that class (or good) for every text with words.
    """
    y = np.asarray(labels, np.float64)
    size = len(FAMILIES) << BITS
    if len(set(labels)) < 2:
        sure = 1.0 if not len(y) or y[0] == 1 else -1.0
        return QualityModel(np.zeros((len(FAMILIES), 1 << BITS), np.float32), 0.0, 1.0, 4.0 * sure)
    counts = class_counts or {c: int((y == c).sum()) for c in (0, 1)}
    n = len(y)
    held = np.arange(n) % 4 == 3
    if len(set(y[held])) < 2 or len(set(y[~held])) < 2:
        held[:] = False
    r, c, v = _matrix(texts)
    train = ~held[r]
    tr, tc, tv = r[train], c[train], v[train]
    balance = np.where(y == 1, 0.5 / (y[~held] == 1).sum(), 0.5 / (y[~held] == 0).sum()) * ~held
    w, bias, gw, gb = np.zeros(size), 0.0, np.full(size, 1e-8), 1e-8
    for _ in range(epochs):
        z = np.bincount(tr, tv * w[tc], n) + bias
        d = balance * (1 / (1 + np.exp(-np.clip(z, -50, 50))) - y)
        grad = np.bincount(tc, tv * d[tr], size) + l2 * w
        gw += grad * grad
        gb += d.sum() ** 2
        w -= 0.5 * grad / np.sqrt(gw)
        bias -= 0.5 * d.sum() / np.sqrt(gb)
    use = held if held.any() else ~held
    z = (np.bincount(r, v * w[c], n) + bias)[use]
    prior = np.where(y[use] == 1, counts[1] / (y == 1).sum(), counts[0] / (y == 0).sum())
    slope, shift = _platt(z, y[use], prior / prior.mean())
    return QualityModel(w.reshape(len(FAMILIES), -1).astype(np.float32), bias, slope, shift)


def train(docs: DataFrame, labels: DataFrame, per_class: int = PER_CLASS, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> QualityModel:
    """Fit on at most ``per_class`` labelled rows of each class, those of the lowest identifier hashes.

    Contradicting labels count as bad; labels without a document, and null labels, are left out.
    Texts of more than ``FIT_BYTES`` aren't fitted on.
    """
    known = narrow(labels, id_col, label_col).where("_0 is not null and _1 in (0, 1)").groupBy("_0").agg(F.min("_1").cast("int").alias("_y"))
    counts = {r["_y"]: r["count"] for r in known.groupBy("_y").count().collect()}
    order = [F.xxhash64("_0", F.lit(3)), "_0"]
    sample = known.where("_y = 0").orderBy(*order).limit(per_class).unionByName(known.where("_y = 1").orderBy(*order).limit(per_class))
    texts = narrow(docs, id_col, text_col).where("_1 is not null").withColumnRenamed("_0", "_id")
    texts = texts.where(F.octet_length("_1") <= FIT_BYTES)
    # Of rows that repeat an identifier the least text counts, so 2 * per_class rows of FIT_BYTES at most come to the driver.
    got = texts.join(F.broadcast(sample), F.col("_id") == F.col("_0")).groupBy("_id").agg(F.min("_1").alias("_1"), F.first("_y").alias("_y")).toArrow()
    rows = sorted(zip(got["_id"].to_pylist(), got["_1"].to_pylist(), got["_y"].to_pylist()), key=lambda r: (zlib.crc32(repr(r[0]).encode()), r))
    return fit([r[1] for r in rows], [r[2] for r in rows], {0: counts.get(0, 0), 1: counts.get(1, 0)})


def probability(docs: DataFrame, model: QualityModel, text: Column) -> Column:
    """Column of P(good); null, empty and blank texts get 0."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def score(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        m = shared.value
        for batch in batches:
            yield pa.array(m.probabilities(batch), pa.float64())

    score.__annotations__ = {"batches": Iterator[pa.Array], "return": Iterator[pa.Array]}
    return F.arrow_udf(score, "double")(text)


def keep_quality(docs: DataFrame, model: QualityModel, threshold: float = THRESHOLD, text_col: str = "text") -> DataFrame:
    """Rows of ``docs``, all columns, whose text is good with at least ``threshold``.

    Rows are judged one by one, so repeats share their fate; null, empty and blank texts go.
    """
    return docs.where(probability(docs, model, F.col(f"`{text_col}`")) >= F.lit(threshold))


def quality_scores(docs: DataFrame, model: QualityModel, threshold: float = THRESHOLD, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, p_good, keep) of every row."""
    d = narrow(docs, id_col, text_col)
    return d.select(F.col("_0").alias("doc_id"), probability(d, model, F.col("_1")).alias("p_good")).withColumn("keep", F.col("p_good") >= threshold)
