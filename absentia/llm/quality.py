"""Quality classifier: naive Bayes log-count ratios under a linear hinge-loss model.

Every text becomes a set of n-gram indicators (words, word shapes with their pairs and triples, repeated
neighbours, byte 4-grams).  Each indicator is scaled by the log ratio of its smoothed document counts in the two classes;
rows are brought to unit length; a linear model is fitted by dual coordinate descent on the squared hinge
loss and blended with the ratios themselves; a logistic curve fitted on a held-back part of the training
sample turns margins into probabilities.  Fitting happens on a bounded labelled sample (``sample_rows``);
scoring reads every text whole, with no shuffle.

Defined cases: a null text is an empty one and scores as the curve maps the bias; rows with equal texts get equal
scores; an empty table gives no rows; without labels of both classes every score is the share of label 1
(0.5 without labels); a class with a single row goes into the fit, and the curve is then fitted on the same rows.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from .common import NONBLANK, U64, Words, buckets, distinct_rows, fold_of, labelled_rows, map_rows, ngram_hash, row_sums, slices, table

BITS = 18


def indicators(texts: pa.Array, bits: int = BITS) -> tuple[np.ndarray, np.ndarray]:
    """Distinct hashed n-gram indicators of every text and the row offsets."""
    w = Words(texts, NONBLANK, lower=False)
    shape = _shapes(w)
    start, end = w.first[:-1], w.first[1:]
    parts = [(buckets(w.hash, 1, bits), start, end), (buckets(shape, 2, bits), start, end)]
    for n, salt in ((2, 3), (3, 4)):
        parts.append((buckets(ngram_hash(shape, n), salt, bits), start, end - n + 1))
    parts.append((buckets((w.hash[1:] == w.hash[:-1]).astype(U64), 6, bits), start, end - 1))
    r = w.raw.astype(np.uint32)
    gram = r[:-3] | (r[1:-2] << 8) | (r[2:-1] << 16) | (r[3:] << 24)
    gram = (gram * np.uint32(0x9E3779B1)) ^ (gram >> 15)
    parts.append((((gram * np.uint32(0x85EBCA77)) >> np.uint32(32 - bits)).astype(np.int32), w.offsets[:-1], w.offsets[1:] - 3))
    return distinct_rows(parts, 1 << bits)


_KIND = np.full(256, 3, np.int64)  # other
_KIND[0x30:0x3A] = 0
_KIND[0x41:0x5B] = 1
_KIND[0x61:0x7B] = 2
_KIND[0x80:] = 2


def _shapes(w: Words) -> np.ndarray:
    """A word's shape: which kinds of characters it starts and ends with, which it holds, a length class."""
    if not len(w.start):
        return np.zeros(0, U64)
    kinds = _KIND[w.raw]
    held = np.zeros(len(w.start), np.int64)
    for k in range(4):
        total = np.concatenate([[0], np.cumsum(kinds == k)])
        held |= ((total[w.end] - total[w.start]) > 0).astype(np.int64) << k
    size = np.minimum(np.log2(w.end - w.start + 1).astype(np.int64), 7)
    last = np.where(kinds[w.end - 1] == 3, w.raw[w.end - 1].astype(np.int64), 256 + kinds[w.end - 1])
    return (((kinds[w.start] * 16 + held) * 8 + size) * 512 + last).astype(U64)


@dataclass
class QualityModel:
    weight: np.ndarray
    bias: float
    slope: float
    shift: float
    constant: float | None
    bits: int = BITS

    def margins(self, texts: pa.Array) -> np.ndarray:
        value, offsets = indicators(texts, self.bits)
        return row_sums(self.weight[value], offsets) / np.sqrt(np.maximum(np.diff(offsets), 1)) + self.bias

    def score(self, texts: pa.Array) -> np.ndarray:
        if self.constant is not None:
            return np.full(len(texts), self.constant)
        return 1.0 / (1.0 + np.exp(-np.clip(self.slope * self.margins(texts) + self.shift, -40, 40)))


def fit_quality(texts: list[str], y: np.ndarray, bits: int = BITS, epochs: int = 12, cost: float = 1.0, blend: float = 0.25, seed: int = 7) -> QualityModel:
    """Fit on texts with labels 0 and 1; see the module docstring."""
    y = np.asarray(y)
    if not len(y) or y.min() == y.max():
        return QualityModel(np.zeros(1 << bits), 0.0, 1.0, 0.0, float(y.mean()) if len(y) else 0.5, bits)
    value, offsets = _features(texts, bits)
    order = np.random.default_rng(seed).permutation(len(y))
    held = np.zeros(len(y), bool)
    held[order[: max(2, len(y) // 5)]] = True
    if any(len(np.unique(part)) < 2 for part in (y[held], y[~held])):  # too few rows to hold a part back
        held[:] = True
        model = _fit_part(value, offsets, y, np.arange(len(y)), bits, epochs, cost, blend, seed)
    else:
        model = _fit_part(value, offsets, y, np.flatnonzero(~held), bits, epochs, cost, blend, seed)
    margin = row_sums(model[0][value], offsets) / np.sqrt(np.maximum(np.diff(offsets), 1)) + model[1]
    slope, shift = _platt(margin[held], y[held])
    full = _fit_part(value, offsets, y, np.arange(len(y)), bits, epochs, cost, blend, seed)
    return QualityModel(full[0], full[1], slope, shift, None, bits)


def _features(texts: list[str], bits: int) -> tuple[np.ndarray, np.ndarray]:
    values, counts = [], []
    for part in slices(pa.record_batch([pa.array(texts, pa.large_string())], ["t"]), "t"):
        v, o = indicators(part.column(0), bits)
        values.append(v.astype(np.int32))
        counts.append(np.diff(o))
    return np.concatenate(values), np.concatenate([[0], np.cumsum(np.concatenate(counts))])


def _fit_part(value, offsets, y, rows, bits, epochs, cost, blend, seed):
    size = 1 << bits
    doc_counts = []
    for label in (1, 0):
        own = rows[y[rows] == label]
        c = np.zeros(size)
        for i in own:
            c[value[offsets[i] : offsets[i + 1]]] += 1
        doc_counts.append((c + 1.0) / (len(own) + 2.0))
    ratio = np.log(doc_counts[0] / doc_counts[1])
    target = np.where(y[rows] == 1, 1.0, -1.0)
    share = np.array([(target == t).mean() for t in (1.0, -1.0)])
    weight_of = np.where(target > 0, 0.5 / share[0], 0.5 / share[1]) * cost
    w, bias = np.zeros(size), 0.0
    alpha = np.zeros(len(rows))
    diag = 0.5 / weight_of
    unit = 1.0 / np.sqrt(np.maximum(np.diff(offsets), 1))
    square = np.array([float(np.square(ratio[value[offsets[i] : offsets[i + 1]]]).sum()) * unit[i] ** 2 + 1.0 for i in rows]) + diag
    rng = np.random.default_rng(seed)
    for _ in range(epochs):
        moved = 0.0
        for k in rng.permutation(len(rows)):
            i, t = rows[k], target[k]
            v = value[offsets[i] : offsets[i + 1]]
            r = ratio[v] * unit[i]
            gradient = t * (float(w[v] @ r) + bias) - 1.0 + diag[k] * alpha[k]
            if alpha[k] == 0.0 and gradient >= 0.0:
                continue
            new = max(alpha[k] - gradient / square[k], 0.0)
            step = (new - alpha[k]) * t
            if step:
                w[v] += step * r
                bias += step
                moved = max(moved, abs(step))
                alpha[k] = new
        if moved < 1e-3:
            break
    mean = np.abs(w).mean()
    return ((1.0 - blend) * mean + blend * w) * ratio, bias * blend


def _platt(margin: np.ndarray, y: np.ndarray, steps: int = 60) -> tuple[float, float]:
    """Logistic curve through margins by Newton steps on smoothed targets."""
    pos, neg = max((y == 1).sum(), 0), max((y == 0).sum(), 0)
    t = np.where(y == 1, (pos + 1.0) / (pos + 2.0), 1.0 / (neg + 2.0))
    spread = margin.std() or 1.0
    a, b = 1.0 / spread, 0.0
    for _ in range(steps):
        p = 1.0 / (1.0 + np.exp(-np.clip(a * margin + b, -35, 35)))
        g = np.array([((p - t) * margin).sum() + 1e-6 * a, (p - t).sum()])
        s = np.maximum(p * (1 - p), 1e-9)
        h = np.array([[(s * margin * margin).sum() + 1e-6, (s * margin).sum()], [(s * margin).sum(), s.sum() + 1e-6]])
        step = np.linalg.solve(h, g)
        a, b = a - step[0], b - step[1]
        if np.abs(step).max() < 1e-7:
            break
    return float(a), float(b)


def fit_quality_model(docs: DataFrame, labels: DataFrame, sample_rows: int = 6_000, **options) -> QualityModel:
    """Fit on at most ``sample_rows`` labelled rows outside the held-out fold."""
    rows = labelled_rows(docs, labels, "quality", {None: sample_rows})
    return fit_quality([r.text for r in rows], np.array([r.y for r in rows], np.int64), **options)


def score_quality(docs: DataFrame, model: QualityModel, threshold: float = 0.3, keep: list[str] | None = None, only_good: bool = False, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Columns ``keep`` of docs with held_out, score and predicted; with only_good just the accepted rows."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def score(part: pa.RecordBatch) -> dict:
        s = shared.value.score(part.column(text_col))
        return {"held_out": fold_of(part.column(id_col)) == 0, "score": s, "predicted": (s >= threshold).astype(np.int32), "_good": s >= threshold}

    added = [T.StructField("held_out", T.BooleanType()), T.StructField("score", T.DoubleType()), T.StructField("predicted", T.IntegerType())]
    keep = docs.columns if keep is None else keep
    if only_good:
        return map_rows(docs, lambda p: {"_good": pa.array(shared.value.score(p.column(text_col)) >= threshold)}, [], text_col, keep, where="_good")
    return map_rows(docs, score, added, text_col, keep)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = fit_quality_model(docs, table(spark, sf_dir, "labels"))
    return score_quality(docs, model, keep=["doc_id"])
