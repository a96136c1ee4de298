"""Top-k through the tree, best bound first."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import bounds
from ..operators.topk import Corpus, scored
from ..types import Question, SpatialQuery
from .context import Context
from .reader import FRONTIER_LIMIT, TreeReader


def topk_index(bench, q: SpatialQuery, model: str = "jaccard", wave: int = 16) -> DataFrame:
    """The k best objects: nodes of any level by falling bound, ``wave`` at a time, until none that is unopened can reach the k-th score.

    Only the bounds are worked out on the driver; the objects of the leaves read are scored by Spark.  Where the driver
    does not hold the objects either, a wave is a job that gives its k best, and has half of the nodes opened before at
    least, so jobs grow with the logarithm of the tree.
    """
    c = bench.corpus
    n = len(q.keywords)
    from ..functions import candidates as cand
    from ..functions.scoring import sdist

    encoded = c.objects.select("obj_id", cand.bits(F.col("doc"), q.keywords).alias("b"), F.col("doc_len").cast("long").alias("doc_len"), sdist(F.col("x"), F.col("y"), q.x, q.y, c.space).alias("d"))
    ctx = Context(c, Question(q, (0,), 0.5, model), q.keywords, (1 << n) - 1, encoded, np.zeros(1, np.int64), np.zeros(1, np.int64), np.zeros(1), np.zeros(n))
    r = TreeReader(ctx, bench.tree)
    level, ids, upper = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)

    def bounded(at: int, nodes) -> None:
        nonlocal level, ids, upper
        near, _ = r.distances(nodes)
        own = bounds.st_upper(nodes, near, np.array([ctx.mask0]), q.alpha, model)[:, 0]
        level, ids, upper = np.append(level, np.full(len(own), at)), np.append(ids, nodes.ids), np.append(upper, own)

    bounded(bench.tree.height, r.root())
    best, leaves, top, opened = np.zeros(0), [], [], 0
    while len(ids) and (len(best) < q.k or upper.max() + bounds.SLACK >= best.min()):
        rows = np.argsort(-upper, kind="stable")[: wave if r.held is not None else max(r.wave, opened // 2)]
        if len(best) == q.k:
            rows = rows[upper[rows] + bounds.SLACK >= best.min()]
        taken = [(at, np.sort(ids[rows][level[rows] == at])) for at in np.unique(level[rows]).tolist()]
        stay = np.ones(len(ids), bool)
        stay[rows] = False
        level, ids, upper = level[stay], ids[stay], upper[stay]
        opened += len(rows)
        for at, own in taken:
            if at > 1:
                step = max(1, FRONTIER_LIMIT // bench.tree.capacity)
                for i in range(0, len(own), step):
                    bounded(at - 1, r.children(at - 1, own[i : i + step]))
                continue
            if r.held is None:
                found = scored(Corpus(r.of_leaves(c.objects, own), c.space), q, model).select("st", "obj_id").orderBy(F.desc("st"), "obj_id").limit(q.k).collect()
                top = sorted([*top, *((-f.st, f.obj_id) for f in found)])[: q.k]
                best = np.array([-s for s, _ in top])
                continue
            b, length, d = r.objects(own)
            best = np.sort(np.concatenate([best, ctx.st_objects(ctx.mask0, b, length, d)]))[::-1][: q.k]
            leaves += own.tolist()
    chosen = Corpus(r.of_leaves(c.objects, np.array(leaves, np.int64)) if r.held is not None else c.objects.where(F.col("obj_id").isin([i for _, i in top])), c.space)
    return scored(chosen, q, model).select("obj_id", "st").orderBy(F.desc("st"), "obj_id").limit(q.k)
