"""Toxicity by non-negative positive-unlabelled learning.

Confirmed toxic texts are the positives; a sample of labelled rows whose labels are not read is the unlabelled
set.  A linear model over word and byte n-gram indicators is trained by Adam on the class-prior-corrected risk

    prior * R_pos(+1)  +  max(0, R_unl(-1) - prior * R_pos(-1))

in the logistic loss, whole samples at a time.  While the second term is below zero its gradient is followed in
reverse, which stops the model from explaining unlabelled positives away.  Training starts from the log ratios of
the indicators' rates; ``ties`` names the shrinkages it is tried with: "start" pulls the weights to where they
began, "zero" to nothing.  Of the models trained, the one with the least squared error on the calibration rows,
after calibration, is kept: few positives favour the first pull, many the second.

The class prior is the share of label 1 among all labelled training rows.  Calibration is a rising step curve
fitted on labelled training rows, without the positives that the risk used, so 0.5 is the even-odds cut; a small
part of a score is the logistic of the margin, so equal steps still rank by it.  Samples are bounded by
``positives``, ``unlabelled`` and ``calibration``, and their texts are read in one scan; scoring reads every text
whole, with no shuffle.

Defined cases: a null text is an empty one; equal texts get equal scores; an empty table gives no rows;
without a confirmed positive every score is the prior (0.0 without labels); calibration rows of one class, or
none, leave the logistic of the margin as the score.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import ALNUM, Words, buckets, distinct_rows, fold_column, fold_of, labelled_rows, map_rows, row_sums, slices, table

BITS = 19
HEAD = 5
#: The part of a score that is the plain logistic of the margin.
RANKING = 0.01


def indicators(texts: pa.Array, bits: int = BITS) -> tuple[np.ndarray, np.ndarray]:
    """Distinct hashed words and word beginnings (HEAD bytes, and HEAD-1) of every lower-cased text."""
    w = Words(texts, ALNUM)
    start, end = w.first[:-1], w.first[1:]
    parts = [(buckets(w.hash, 1, bits), start, end)]
    for size in (HEAD, HEAD - 1):
        parts.append((buckets(w.span_hash(w.start, np.minimum(w.start + size, w.end)), size, bits), start, end))
    return distinct_rows(parts, 1 << bits)


def _logistic(z: np.ndarray) -> np.ndarray:
    return 1.0 / (1.0 + np.exp(-np.clip(z, -40, 40)))


@dataclass
class ToxicityModel:
    """``steps``: margins and the calibrated scores there, risen linearly between; None without calibration."""

    weight: np.ndarray
    bias: float
    constant: float | None
    steps: tuple[np.ndarray, np.ndarray] | None = None
    bits: int = BITS

    def margins(self, texts: pa.Array) -> np.ndarray:
        value, offsets = indicators(texts, self.bits)
        return row_sums(self.weight[value], offsets) + self.bias

    def calibrated(self, margin: np.ndarray) -> np.ndarray:
        plain = _logistic(margin)
        return plain if self.steps is None else (1.0 - RANKING) * np.interp(margin, *self.steps) + RANKING * plain

    def score(self, texts: pa.Array) -> np.ndarray:
        if self.constant is not None:
            return np.full(len(texts), self.constant)
        return self.calibrated(self.margins(texts))


def rising_steps(margin: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Least-squares non-decreasing curve through (margin, label): neighbouring blocks out of order are pooled."""
    at, first, n = np.unique(margin, return_index=False, return_inverse=True, return_counts=True)
    hits = np.bincount(first.ravel(), np.asarray(y, np.float64), len(at))
    blocks: list[list[float]] = []  # from, to, hits, rows
    for x, k, m in zip(at, hits, n):
        blocks.append([x, x, k, m])
        while len(blocks) > 1 and blocks[-2][2] * blocks[-1][3] >= blocks[-1][2] * blocks[-2][3]:
            _, to, more, rows = blocks.pop()
            blocks[-1][1:] = [to, blocks[-1][2] + more, blocks[-1][3] + rows]
    xs = np.array([b[k] for b in blocks for k in (0, 1)])
    ys = np.repeat([(b[2] + 0.5) / (b[3] + 1.0) for b in blocks], 2)
    return xs, np.maximum.accumulate(ys)


def _rows(texts: list[str], bits: int) -> tuple[np.ndarray, np.ndarray]:
    values, counts = [np.zeros(0, np.int32)], [np.zeros(0, np.int64)]
    for part in slices(pa.record_batch([pa.array(texts, pa.large_string())], ["t"]), "t"):
        v, o = indicators(part.column(0), bits)
        values.append(v)
        counts.append(np.diff(o))
    return np.concatenate(values), np.concatenate([[0], np.cumsum(np.concatenate(counts))])


def _keep(value, offsets, useful):
    ok = useful[value]
    total = np.concatenate([[0], np.cumsum(ok)])
    return value[ok], total[offsets]


@dataclass
class Sample:
    """Indicators of texts, numbered 0..dim-1, row after row."""

    value: np.ndarray
    offsets: np.ndarray
    dim: int

    @property
    def n(self) -> int:
        return len(self.offsets) - 1

    def margins(self, w: np.ndarray) -> np.ndarray:
        return row_sums(w[self.value], self.offsets) + w[-1]

    def pull(self, by_row: np.ndarray) -> np.ndarray:
        """Gradient of the weights and the bias (last) from that of the rows' margins."""
        return np.append(np.bincount(self.value, np.repeat(by_row, np.diff(self.offsets)), self.dim), by_row.sum())


def corrected_risk(w: np.ndarray, pos: Sample, unl: Sample, prior: float) -> tuple[float, float, np.ndarray]:
    """(positive part, corrected negative part, gradient followed) of weights with the bias last."""
    zp, zu = pos.margins(w), unl.margins(w)
    sp, su = _logistic(zp), _logistic(zu)
    negative = np.logaddexp(0, zu).mean() - prior * np.logaddexp(0, zp).mean()
    if negative >= 0:  # the whole corrected risk
        g = pos.pull(np.full(pos.n, -prior / pos.n)) + unl.pull(su / unl.n)
    else:  # undo what went below zero
        g = pos.pull(prior * sp / pos.n) - unl.pull(su / unl.n)
    return float(prior * np.logaddexp(0, -zp).mean()), float(negative), g


def train(start: np.ndarray, pos: Sample, unl: Sample, prior: float, towards: np.ndarray, strength: float, steps: int, rate: float) -> np.ndarray:
    """Adam on the corrected risk, with the weights (not the bias) pulled to ``towards``."""
    w, m1, m2 = start.copy(), np.zeros_like(start), np.zeros_like(start)
    for t in range(1, steps + 1):
        g = corrected_risk(w, pos, unl, prior)[2]
        g[:-1] += strength * (w[:-1] - towards)
        m1, m2 = 0.9 * m1 + 0.1 * g, 0.99 * m2 + 0.01 * g * g
        w = w - rate * (m1 / (1 - 0.9**t)) / (np.sqrt(m2 / (1 - 0.99**t)) + 1e-8)
    return w


def fit_toxicity(
    positive: list[str], unlabelled: list[str], prior: float, calibration: tuple[list[str], np.ndarray], bits: int = BITS, steps: int = 200, rate: float = 0.02, ties: dict[str, float] | None = None
) -> ToxicityModel:
    """See the module docstring.  ties: by name the strength of the pull, for "start" divided by the number of positives."""
    size = 1 << bits
    if not positive or not unlabelled or not 0.0 < prior < 1.0:
        return ToxicityModel(np.zeros(size), 0.0, float(prior), None, bits)
    pv, po = _rows(positive, bits)
    uv, uo = _rows(unlabelled, bits)
    n_p, n_u = len(positive), len(unlabelled)
    # Rare indicators can only be remembered, not learnt: keep those that several positives share and
    # whose texts are, by the class prior, positive at least about as often as not, beyond chance.
    seen, there = np.bincount(pv, minlength=size), np.bincount(uv, minlength=size)
    usual = there * (n_p / n_u)
    useful = (seen >= max(2, n_p // 250)) & (seen - usual >= 4.0 * np.sqrt(usual + 0.5)) & (seen / n_p * prior >= 0.4 * (there + 1.0) / (n_u + 1.0))
    number, dim = np.cumsum(useful) - 1, int(useful.sum())
    pos, unl = (Sample(number[v], o, dim) for v, o in (_keep(pv, po, useful), _keep(uv, uo, useful)))
    # start from log ratios of the rates among positives and, by the prior, among the rest
    own, all_ = (seen[useful] + 0.5) / (n_p + 1.0), (there[useful] + 0.5) / (n_u + 1.0)
    begin = 0.5 * np.log(own / np.maximum((all_ - prior * own) / (1 - prior), 0.05 * all_ + 0.2 / n_u))
    start = np.append(begin, np.log(prior / (1 - prior)))
    texts, y = calibration
    y = np.asarray(y)
    cv, co = _keep(*_rows(list(texts), bits), useful)
    held = Sample(number[cv], co, dim)
    best = None
    for name, strength in (ties or {"start": 0.1, "zero": 3e-4}).items():
        towards, pull = (begin, strength / n_p) if name == "start" else (np.zeros(dim), strength)
        w = train(start, pos, unl, prior, towards, pull, steps, rate)
        full = np.zeros(size)
        full[useful] = w[:-1]
        model, error = ToxicityModel(full, float(w[-1]), None, None, bits), 0.0
        if len(y) and y.min() != y.max():
            margin = held.margins(w)
            model.steps = rising_steps(margin, y)
            error = float(np.square(model.calibrated(margin) - y).mean())
        if best is None or error < best[0]:
            best = (error, model)
    return best[1]


def class_prior(labels: DataFrame, label: str, id_col: str = "doc_id") -> float:
    """The share of label 1 among all labelled rows outside the held-out fold; of an id labelled more than once the largest label counts."""
    rows = labels.where(F.col(label).isNotNull() & F.col(id_col).isNotNull() & (fold_column(id_col) != 0))
    return float(rows.groupBy(id_col).agg(F.max(F.col(label).cast("int")).alias("_y")).agg(F.avg("_y")).first()[0] or 0.0)


def fit_toxicity_model(docs: DataFrame, labels: DataFrame, positives: int = 3_000, unlabelled: int = 9_000, calibration: int = 4_000, **options) -> ToxicityModel:
    """Fit on bounded samples of labelled rows outside the held-out fold.

    Three quarters of the positives train; the first ``unlabelled`` of a hash order over all labelled rows are
    the unlabelled set, their labels unread; the first ``calibration`` of it that are not training positives calibrate.
    """
    rows = labelled_rows(docs, labels, "toxic", {None: max(unlabelled, calibration), 1: positives})
    pos = [r for r in rows if r.y == 1][:positives]
    keep = np.zeros(len(pos), bool)
    keep[np.random.default_rng(3).permutation(len(pos))[: max(1, len(pos) * 3 // 4)]] = True
    own = {t.text for t, ok in zip(pos, keep) if ok}
    mixed = [r for r in rows if r.place is not None]
    rest = [r for r in mixed[:calibration] if r.y == 0 or r.text not in own]
    return fit_toxicity([r.text for r, ok in zip(pos, keep) if ok], [r.text for r in mixed[:unlabelled]], class_prior(labels, "toxic"), ([r.text for r in rest], np.array([r.y for r in rest], np.int64)), **options)


def score_toxicity(docs: DataFrame, model: ToxicityModel, threshold: float = 0.5, keep: list[str] | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Columns ``keep`` of docs (all by default) with held_out, score and predicted."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def score(part: pa.RecordBatch) -> dict:
        s = shared.value.score(part.column(text_col))
        return {"held_out": fold_of(part.column(id_col)) == 0, "score": s, "predicted": (s >= threshold).astype(np.int32)}

    added = [T.StructField("held_out", T.BooleanType()), T.StructField("score", T.DoubleType()), T.StructField("predicted", T.IntegerType())]
    return map_rows(docs, score, added, text_col, docs.columns if keep is None else keep)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = fit_toxicity_model(docs, table(spark, sf_dir, "labels"))
    return score_toxicity(docs, model, keep=["doc_id"])
