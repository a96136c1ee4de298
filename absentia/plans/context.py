"""What a question needs of its corpus, and exact ranks of many candidates in one scan."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import candidates as cand
from ..functions.penalty import k_prime, penalty
from ..functions.scoring import blend_np, bits_np, sdist, similarity_np
from ..operators.topk import Corpus
from ..sources.shared import fresh
from ..types import Question, QuestionError, Refined

SIGNATURES = 400_000
CELLS = 4_000_000


@dataclass
class Context:
    """A validated question bound to a corpus: universe, encoded objects, the missing objects' own values."""

    corpus: Corpus
    question: Question
    members: tuple[str, ...]
    mask0: int
    encoded: DataFrame  # obj_id, b, doc_len, d
    m_bits: np.ndarray
    m_len: np.ndarray
    m_dist: np.ndarray
    weights: np.ndarray
    r0: int = 0

    @property
    def n(self) -> int:
        return len(self.members)

    def st_missing(self, masks) -> np.ndarray:
        """Scores of the missing objects under each mask (masks x missing)."""
        masks = np.asarray(masks, np.int64)
        text = similarity_np(bits_np(masks[:, None] & self.m_bits[None, :]), self.m_len[None, :], bits_np(masks)[:, None], self.question.model)
        return blend_np(self.m_dist[None, :], text, self.question.query.alpha)

    def st_objects(self, mask: int, b: np.ndarray, length: np.ndarray, d: np.ndarray) -> np.ndarray:
        text = similarity_np(bits_np(b & mask), length, bits_np(np.array([mask]))[0], self.question.model)
        return blend_np(d, text, self.question.query.alpha)

    def key(self, mask: int, rank: int) -> tuple:
        """Order of answers: penalty, then fewer edits, then particularity, then the mask."""
        d = int(bits_np(np.array([mask ^ self.mask0]))[0])
        p = penalty(rank, d, self.question.query.k, self.r0, self.n, self.question.lam)
        return (p, d, -float(cand.total_particularity(np.array([mask]), self.mask0, self.weights)[0]), mask)

    def refined(self, mask: int, rank: int, method: str, stats: dict | None = None, exact: bool = True) -> Refined:
        k0 = self.question.query.k
        p, d, *_ = self.key(mask, rank)
        k = k_prime(rank, k0)
        return Refined(int(mask), cand.words_of(int(mask), self.members), int(rank), k, k - k0, d, p, exact, method, dict(stats or {}))

    def basic(self) -> Refined:
        """Keep the keywords and enlarge k."""
        return self.refined(self.mask0, self.r0, "basic")

    def all_masks(self, allow_empty: bool = True) -> np.ndarray:
        if self.n > 20:
            raise QuestionError(f"2**{self.n} candidates are too many to enumerate; use a sample")
        return np.arange(0 if allow_empty else 1, 1 << self.n, dtype=np.int64)


def bind(corpus: Corpus, question: Question) -> Context:
    """Three small jobs: the missing rows, the universe's keyword counts, the original rank."""
    question.validate()
    q = question.query
    ids = list(question.missing_ids)
    rows = corpus.objects.where(F.col("obj_id").isin(ids)).select("obj_id", "x", "y", "doc", sdist(F.col("x"), F.col("y"), q.x, q.y, corpus.space).alias("d")).limit(len(ids) + 1).collect()
    if {r.obj_id for r in rows} != set(ids) or len(rows) != len(ids):
        raise QuestionError("a missing object is unknown or its id is not unique")
    rows.sort(key=lambda r: ids.index(r.obj_id))
    docs = [list(r.doc) for r in rows]
    members, mask0 = cand.universe(q.keywords, docs)
    encoded = corpus.objects.select("obj_id", cand.bits(F.col("doc"), members).alias("b"), F.col("doc_len").cast("long").alias("doc_len"), sdist(F.col("x"), F.col("y"), q.x, q.y, corpus.space).alias("d"))
    counts = dict(corpus.objects.select(F.explode("doc").alias("k")).where(F.col("k").isin(list(members))).groupBy("k").count().collect()) if members else {}
    weights = cand.particularity_set(members, counts, corpus.space.n, docs)
    ctx = Context(
        corpus, question, members, mask0, encoded, np.array([cand.mask_of(d, members) for d in docs], np.int64), np.array([len(set(d)) for d in docs], np.int64), np.array([float(r.d) for r in rows]), weights
    )
    ctx.r0 = int(rank_scan(ctx, mask0).max())
    if ctx.r0 <= q.k:
        raise QuestionError("nothing is missing: every named object is in the result")
    return ctx


def rank_scan(ctx: Context, mask: int) -> np.ndarray:
    """Ranks of the missing objects under one mask: one aggregation in generated code."""
    q, model = ctx.question.query, ctx.question.model
    from ..functions.scoring import blend, similarity

    size = int(bits_np(np.array([mask]))[0])
    text = similarity(F.bit_count(F.col("b").bitwiseAND(F.lit(int(mask)).cast("long"))), F.col("doc_len"), F.lit(size), model)
    st = blend(F.col("d"), text, q.alpha)
    bars = ctx.st_missing([mask])[0]
    row = ctx.encoded.agg(*[F.count_if(st > F.lit(float(v))).alias(f"c{i}") for i, v in enumerate(bars)]).first()
    return np.array([c + 1 for c in row], np.int64)


# ---------------------------------------------------------------- one scan for all candidates


def exact_cuts(text: np.ndarray, bar: np.ndarray, alpha: float) -> np.ndarray:
    """For each (text similarity, score bar) the double t with: score > bar exactly if the distance is below t.

    The score falls with the distance in floating point too, so t is found by bisection over doubles.
    """
    text, bar = np.broadcast_arrays(text, bar)
    shape, text, bar = text.shape, text.ravel(), bar.ravel()
    beats = lambda d, at: blend_np(d, text[at], alpha) > bar[at]
    every = np.arange(len(text))
    guess = 1.0 - (bar - (1.0 - alpha) * text) / alpha
    lo, hi = np.maximum(guess - 1e-14 / alpha, 0.0), np.maximum(guess + 1e-14 / alpha, 1e-300)
    lo = np.where(beats(lo, every), lo, 0.0)
    hi = np.where(beats(hi, every), 1e12, hi)
    never = ~beats(np.zeros(len(text)), every)
    a, b = lo.view(np.int64).copy(), hi.view(np.int64).copy()
    live = np.flatnonzero((b - a > 1) & ~never)
    while len(live):
        mid = a[live] + (b[live] - a[live]) // 2
        ok = beats(mid.view(np.float64), live)
        a[live], b[live] = np.where(ok, mid, a[live]), np.where(ok, b[live], mid)
        live = live[b[live] - a[live] > 1]
    return np.where(never, 0.0, b.view(np.float64)).reshape(shape)


def _combined(contexts: list[Context]) -> DataFrame:
    """One row per object with every question's bits and distance."""
    base = contexts[0].corpus
    cols = [F.col("doc_len").cast("long").alias("doc_len")]
    for i, c in enumerate(contexts):
        q = c.question.query
        cols += [cand.bits(F.col("doc"), c.members).alias(f"b{i}"), sdist(F.col("x"), F.col("y"), q.x, q.y, base.space).alias(f"d{i}")]
    return base.objects.select(*cols)


def ranks_one_scan(contexts: list[Context], masks: list[np.ndarray]) -> list[np.ndarray]:
    """For each question the ranks (masks x missing) under its masks, in one scan for all of them.

    Objects of equal bits and length (a signature) have equal similarity under every mask, so each
    (signature, mask, missing object) has one cut distance.  Tasks find each object's place among its
    signature's cuts by bisection and send only their tallies; cumulative tallies are the ranks.
    More cells than ``CELLS``, or signatures than ``SIGNATURES``, are worked off in several scans.
    """
    objects = _combined(contexts)
    k = len(contexts)

    def rows_of(seen: set) -> pa.RecordBatch:
        q, b, n = zip(*seen) if seen else ((), (), ())
        return pa.RecordBatch.from_arrays([pa.array(q, pa.int32()), pa.array(b, pa.int64()), pa.array(n, pa.int64())], ["q", "b", "len"])

    def kinds(batches: Iterator[pa.RecordBatch], most=SIGNATURES) -> Iterator[pa.RecordBatch]:
        seen: set = set()
        for batch in batches:
            length = batch.column(0).to_numpy()
            for i in range(k):
                pairs = np.unique(np.stack([batch.column(1 + 2 * i).to_numpy(), length], 1), axis=0)
                seen.update((i, int(b), int(n)) for b, n in pairs)
            if len(seen) > most:
                yield rows_of(seen)
                seen.clear()
        yield rows_of(seen)

    kept = objects.mapInArrow(kinds, "q int, b long, len long").distinct()
    out: list[np.ndarray] = [np.zeros((len(m), len(c.m_bits)), np.int64) for c, m in zip(contexts, masks)]
    for found in _slabs(kept):
        _add_counts(objects, contexts, masks, found, out)
    return [o + 1 for o in out]


def _slabs(kinds: DataFrame) -> Iterator[pa.Table]:
    """The signatures in tables of about ``SIGNATURES`` rows at most, each signature in one of them.

    Beyond that many they are written and dealt out by a hash, so that none has to be left out.
    """
    found = kinds.limit(SIGNATURES + 1).toArrow()
    if found.num_rows <= SIGNATURES:
        yield found
        return
    spark = kinds.sparkSession
    path = fresh(spark, "signatures")
    kinds.write.parquet(path)
    table = spark.read.parquet(path)
    parts = 2 * -(-table.count() // SIGNATURES)
    for part in range(parts):
        yield table.where(F.pmod(F.xxhash64("q", "b", "len"), F.lit(parts)) == part).toArrow()


def _add_counts(objects: DataFrame, contexts: list[Context], masks: list[np.ndarray], found: pa.Table, out: list[np.ndarray]) -> None:
    """Adds to ``out`` how many objects of the given signatures beat each missing object under each mask."""
    q_of, b_of, n_of = (found[c].to_numpy() for c in ("q", "b", "len"))
    jobs: list[list[tuple[int, int, int]]] = [[]]
    room = CELLS
    for i, (c, m) in enumerate(zip(contexts, masks)):
        width = max(1, int((q_of == i).sum()) * len(c.m_bits))
        at = 0
        while at < len(m):
            take = max(1, min(len(m) - at, room // width))
            if take * width > room and jobs[-1]:
                jobs.append([])
                room = CELLS
                continue
            jobs[-1].append((i, at, at + take))
            room -= take * width
            at += take
            if room <= 0:
                jobs.append([])
                room = CELLS
    for job in jobs:
        if not job:
            continue
        tables, offset, plans = {}, 0, []
        for i, lo, hi in job:
            c, own = contexts[i], np.flatnonzero(q_of == i)
            ms, b, n = masks[i][lo:hi], b_of[own], n_of[own]
            text = similarity_np(bits_np(b[:, None] & ms[None, :]), n[:, None], bits_np(ms)[None, :], c.question.model)
            bars = c.st_missing(ms)  # masks x missing
            cuts = exact_cuts(text[:, :, None], bars[None, :, :], c.question.query.alpha).reshape(len(own), bars.size)
            order = np.argsort(cuts, axis=1, kind="stable")
            key = (b << np.int64(20)) | n
            by = np.argsort(key)
            tables.setdefault(i, []).append((key[by], np.take_along_axis(cuts, order, 1)[by], offset))
            plans.append((i, lo, hi, order[by], offset, len(own), cuts.shape[1]))
            offset += len(own) * (cuts.shape[1] + 1)
        shared = objects.sparkSession.sparkContext.broadcast(tables)

        def tally(batches: Iterator[pa.RecordBatch], shared=shared, size=offset) -> Iterator[pa.RecordBatch]:
            total = np.zeros(size, np.int64)
            for batch in batches:
                length = batch.column(0).to_numpy()
                for i, parts in shared.value.items():
                    key = (batch.column(1 + 2 * i).to_numpy() << np.int64(20)) | length
                    d = batch.column(2 + 2 * i).to_numpy()
                    order = np.argsort(key, kind="stable")
                    starts = np.flatnonzero(np.r_[True, key[order][1:] != key[order][:-1]]) if len(key) else []
                    for keys, cuts, base in parts:
                        for a, z in zip(starts, [*starts[1:], len(key)]):
                            row = int(np.searchsorted(keys, key[order[a]]))
                            if row == len(keys) or keys[row] != key[order[a]]:
                                continue  # a signature of another slab
                            place = np.searchsorted(cuts[row], d[order[a:z]], side="right")
                            total[base + row * (cuts.shape[1] + 1) :][: cuts.shape[1] + 1] += np.bincount(place, minlength=cuts.shape[1] + 1)
            at = np.flatnonzero(total)
            yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total[at])], ["cell", "n"])

        sums = objects.mapInArrow(tally, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).toArrow()
        total = np.zeros(offset, np.int64)
        total[sums["cell"].to_numpy()] = sums["n"].to_numpy()
        for i, lo, hi, order, base, rows, width in plans:
            if not rows:
                continue
            below = np.cumsum(total[base : base + rows * (width + 1)].reshape(rows, width + 1), axis=1)[:, :width]
            counts = np.zeros((rows, width), np.int64)
            np.put_along_axis(counts, order, below, 1)
            out[i][lo:hi] += counts.sum(0).reshape(hi - lo, -1)
