"""bound_prune with the frontier on the executors.

The driver method holds the open nodes; this one never does.  Each level is one job: nodes under open
parents are bounded against all live candidates by a NumPy kernel over Arrow batches, tasks send per
candidate sums, and the ids of the nodes that stay open go to a table in the shared folder.  One collect of
(candidates x missing objects) rows per level reaches the driver, whatever the size of the tree.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import bounds
from ..functions import candidates as cand
from ..functions.bounds import Nodes, box_distances
from ..functions.penalty import penalty, text_cost
from ..functions.scoring import bits_np, blend_np, similarity_np
from ..index.tree import Tree
from ..sources.shared import fresh
from ..types import Refined
from .context import Context
from .methods import Best
from .reader import encoded_leaves

_LEVEL = "kind int, mask long, j int, hi long, lo long, node_id long"
SUMS, SETTLED, OPEN = 0, 1, 2


def node_view(ctx: Context, tree: Tree) -> DataFrame:
    """Nodes with the counts of the universe's keywords only: the filter reaches the scan of the count table."""
    known = tree.kcm.where(F.col("keyword").isin(list(ctx.members))).groupBy("level", "node_id").agg(F.map_from_entries(F.collect_list(F.struct("keyword", F.col("n").cast("long")))).alias("kw"))
    return tree.nodes.join(known, ["level", "node_id"], "left").select("level", "node_id", "parent_id", "x0", "x1", "y0", "y1", "cnt", "min_len", "max_len", "other_hist", "kw")


def nodes_of(batch: pa.RecordBatch, members: tuple[str, ...]) -> Nodes:
    """A batch of node rows as arrays."""
    col = {n: batch.column(i) for i, n in enumerate(batch.schema.names)}
    counts = np.zeros((batch.num_rows, len(members)), np.int64)
    hist = []
    for i, (kw, h) in enumerate(zip(col["kw"].to_pylist(), col["other_hist"].to_pylist())):
        known, h = dict(kw or ()), dict(h or ())
        for j, m in enumerate(members):
            c = counts[i, j] = known.get(m, 0)
            if c:
                h[c] -= 1
        hist.append({v: c for v, c in h.items() if c})
    ints = lambda n: np.array([x or 0 for x in col[n].to_pylist()], np.int64)
    box = np.stack([col[n].to_numpy() for n in ("x0", "x1", "y0", "y1")], 1)
    return Nodes(ints("node_id"), ints("parent_id"), box, ints("cnt"), counts, hist, ints("min_len"), ints("max_len"))


def kernel(ctx: Context, masks: np.ndarray):
    """Per task: sums of the bounds of open nodes, exact counts of settled ones, and the ids of open nodes."""
    members, q, model, space = ctx.members, ctx.question.query, ctx.question.model, ctx.corpus.space
    own = tuple(zip(ctx.m_bits.tolist(), ctx.m_len.tolist(), ctx.m_dist.tolist()))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shape = (len(masks), len(own))
        hi, lo, settled, open_ = np.zeros(shape, np.int64), np.zeros(shape, np.int64), np.zeros(shape, np.int64), []
        for batch in batches:
            if not batch.num_rows:
                continue
            nodes = nodes_of(batch, members)
            near, far = box_distances(nodes.box, q.x, q.y, space)
            pair = [bounds.box_kernel(nodes, near, far, masks, b, n, d, q.alpha, model) for b, n, d in own]
            most, least = np.stack([p[0] for p in pair], 2), np.stack([p[1] for p in pair], 2)
            done = (most == least).all((1, 2))
            settled += most[done].sum(0)
            hi += most[~done].sum(0)
            lo += least[~done].sum(0)
            open_.append(nodes.ids[~done])
        m, j = np.meshgrid(masks, np.arange(len(own)), indexing="ij")
        k = m.size
        ids = np.concatenate([*open_, np.zeros(0, np.int64)])
        none = np.zeros(len(ids), np.int64)
        columns = [np.repeat([SUMS, SETTLED, OPEN], [k, k, len(ids)]), np.concatenate([m.ravel(), m.ravel(), none]), np.concatenate([j.ravel(), j.ravel(), none]), np.concatenate([hi.ravel(), settled.ravel(), none]), np.concatenate([lo.ravel(), settled.ravel(), none]), np.concatenate([np.zeros(2 * k, np.int64), ids])]
        types = [pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()]
        yield pa.RecordBatch.from_arrays([pa.array(c.astype(np.int64)).cast(t) for c, t in zip(columns, types)], ["kind", "mask", "j", "hi", "lo", "node_id"])

    return run


def leaf_counts(ctx: Context, objects: DataFrame, masks: np.ndarray) -> np.ndarray:
    """Exact dominators (masks x missing) among some objects, summed in the tasks."""
    bars, alpha, model = ctx.st_missing(masks), ctx.question.query.alpha, ctx.question.model

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(bars.shape, np.int64)
        for batch in batches:
            b, n, d = (batch.column(i).to_numpy() for i in range(3))
            for i, mask in enumerate(masks.tolist()):
                st = blend_np(d, similarity_np(bits_np(b & mask), n, int(mask).bit_count(), model), alpha)
                total[i] += (st[:, None] > bars[i][None, :]).sum(0)
        at = np.arange(total.size)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total.ravel())], ["cell", "n"])

    out = np.zeros(bars.size, np.int64)
    for r in objects.select("b", "doc_len", "d").mapInArrow(run, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).collect():
        out[r.cell] = r.n
    return out.reshape(bars.shape)


def bound_prune_spark(ctx: Context, tree: Tree, batched: bool = True) -> Refined:
    """Same answer as bound_prune; the tables of open nodes live in the shared folder."""
    spark = tree.nodes.sparkSession
    best, view = Best(ctx, ctx.basic()), node_view(ctx, tree).persist()
    q, lam, n = ctx.question.query, ctx.question.lam, ctx.n
    stats: dict[str, float] = {"enumerated": 0, "ranked": 0, "pruned": 0, "stopped": 0, "jobs": 0}
    batches = (cand.at_distance(n, ctx.mask0, d) for d in range(1, n + 1)) if batched else iter([ctx.all_masks()[ctx.all_masks() != ctx.mask0]])
    for live in batches:
        d = bits_np(live ^ ctx.mask0)
        cost = text_cost(int(d.min()), n, lam)
        if cost > best.penalty or (cost == best.penalty and int(d.min()) > best.key[1]):
            break
        stats["enumerated"] += len(live)
        settled = np.zeros((len(live), len(ctx.m_bits)), np.int64)
        open_: DataFrame | None = None
        for level in range(tree.height, 0, -1):
            nodes = view.where(F.col("level") == level)
            if open_ is not None:
                nodes = nodes.join(open_.withColumnRenamed("node_id", "parent_id"), "parent_id", "left_semi")
            path = fresh(spark, "frontier")
            nodes.select("node_id", "parent_id", "x0", "x1", "y0", "y1", "cnt", "min_len", "max_len", "other_hist", "kw").mapInArrow(kernel(ctx, live), _LEVEL).write.parquet(path)
            table = spark.read.schema(_LEVEL).parquet(path)
            rows = table.where(F.col("kind") != OPEN).groupBy("kind", "mask", "j").agg(F.sum("hi").alias("hi"), F.sum("lo").alias("lo")).collect()
            stats["jobs"] += 2
            at = {int(m): i for i, m in enumerate(live)}
            hi, lo = np.zeros_like(settled), np.zeros_like(settled)
            for r in rows:
                if r.kind == SETTLED:
                    settled[at[r.mask], r.j] += r.hi
                else:
                    hi[at[r.mask], r.j], lo[at[r.mask], r.j] = r.hi, r.lo
            high, low = (settled + hi).max(1) + 1, (settled + lo).max(1) + 1
            cost_hi, cost_lo = (np.array([penalty(int(r), int(e), q.k, ctx.r0, n, lam) for r, e in zip(v, d)]) for v in (high, low))
            keep = cost_lo <= min(float(cost_hi.min()), best.penalty)
            stats["pruned"] += int((~keep).sum())
            live, d, settled = live[keep], d[keep], settled[keep]
            if not len(live):
                break
            open_ = table.where(F.col("kind") == OPEN).select("node_id")
        if len(live):
            objects = encoded_leaves(ctx, tree).join(open_.withColumnRenamed("node_id", "leaf_id"), "leaf_id", "left_semi")
            settled = settled + leaf_counts(ctx, objects, live)
            stats["ranked"] += len(live)
            for mask, counts in zip(live.tolist(), settled):
                best.offer(mask, int(counts.max()) + 1)
    view.unpersist()
    return ctx.refined(best.mask, best.rank, "bound_prune_spark", stats)
