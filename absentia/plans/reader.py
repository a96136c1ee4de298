"""Node access for the index methods: one question's view of a tree, with a log of what it touched.

Small trees are read once and kept; larger ones are read level by level for the nodes asked for, so the
driver holds no more than the frontier and its children.  The objects of a corpus too large to be held are counted
by Spark, leaf by leaf, where only their number matters.
"""

from __future__ import annotations

import copy
import threading
import weakref
from collections import OrderedDict

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bounds import Nodes, box_distances
from ..functions.candidates import bits
from ..functions.scoring import blend, sdist, similarity, similarity_np
from ..index.tree import Tree, pages
from .context import Context

#: Trees and corpora up to these sizes are read once; beyond them the nodes and leaves asked for, a wave at a time.
NODE_LIMIT, OBJECT_LIMIT = 200_000, 2_000_000
#: Nodes read at once, and open nodes x candidates x missing objects that the driver holds.
FRONTIER_LIMIT, ROOM = 200_000, 20_000_000


class FrontierTooLarge(RuntimeError):
    """More nodes are open than the driver should hold; one_scan answers such questions."""


def encoded_leaves(ctx: Context, tree: Tree) -> DataFrame:
    """(leaf_id, b, doc_len, d) of every object; without a join where the corpus knows its leaves."""
    if "leaf_id" not in ctx.corpus.objects.columns:
        return ctx.encoded.join(tree.objects.select("obj_id", "leaf_id"), "obj_id").select("leaf_id", "b", "doc_len", "d")
    q = ctx.question.query
    return ctx.corpus.objects.select("leaf_id", bits(F.col("doc"), ctx.members).alias("b"), F.col("doc_len").cast("long").alias("doc_len"), sdist(F.col("x"), F.col("y"), q.x, q.y, ctx.corpus.space).alias("d"))


class TreeReader:
    def __init__(self, ctx: Context, tree: Tree):
        self.ctx, self.tree = ctx, tree
        self.lock = threading.Lock()
        self.pages, self.objects_read = PageBuffer(), 0
        members = list(ctx.members)
        known = tree.kcm.where(F.col("keyword").isin(members)).groupBy("level", "node_id").agg(F.map_from_entries(F.collect_list(F.struct("keyword", F.col("n").cast("long")))).alias("kw"))
        self.view = tree.nodes.join(known, ["level", "node_id"], "left")
        self.leaves = encoded_leaves(ctx, tree)
        self.kept: dict[int, Nodes] | None = None
        self.held = None
        self.room = ROOM
        self.sizes = np.zeros(tree.counts[1], np.int64)  # objects of the leaves seen
        self.near: dict[int, tuple[np.ndarray, ...]] = {}  # objects of leaves that first waves read
        if sum(tree.counts.values()) <= NODE_LIMIT:
            from .distributed import nodes_of

            columns = ["node_id", "parent_id", "x0", "x1", "y0", "y1", "cnt", "min_len", "max_len", "other_hist", "kw"]
            rows = self.view.select("level", *columns).toArrow().sort_by([("level", "ascending"), ("node_id", "ascending")])
            self.kept = {level: nodes_of(rows.filter(pc.equal(rows["level"], level)).select(columns), ctx.members) for level in range(1, tree.height + 1)}
        else:
            self.view = self.view.persist()  # asked for once a wave
        if tree.space.n <= OBJECT_LIMIT:
            t = self.leaves.select(F.col("leaf_id").cast("int").alias("leaf_id"), "b", F.col("doc_len").cast("int").alias("doc_len"), "d").toArrow()
            leaf = t["leaf_id"].to_numpy()
            order = np.argsort(leaf, kind="stable")
            self.held = tuple(t[c].to_numpy()[order] for c in ("leaf_id", "b", "doc_len", "d"))
        else:  # scanned once a job: kept by the executors without the keywords
            self.leaves = self.leaves.persist()
            weakref.finalize(self.leaves, self.leaves._jdf.unpersist).atexit = False
        self.wave = 16 if self.held is not None else 1024  # a wave from Spark costs a job

    @classmethod
    def of(cls, ctx: Context, tree: Tree | TreeReader) -> TreeReader:
        """A reader of the tree, or what a reader of this question holds already, with a log of its own."""
        if not isinstance(tree, TreeReader):
            return cls(ctx, tree)
        if tree.ctx is not ctx:
            raise ValueError("this reader belongs to another question")
        own = copy.copy(tree)
        own.lock, own.pages, own.objects_read = threading.Lock(), PageBuffer(), 0
        return own

    def _nodes(self, rows) -> Nodes:
        rows = sorted(rows, key=lambda r: r.node_id)
        n = self.ctx.n
        counts = np.zeros((len(rows), n), np.int64)
        hist = []
        for i, r in enumerate(rows):
            kw, h = r.kw or {}, dict(r.other_hist or {})
            for j, m in enumerate(self.ctx.members):
                c = kw.get(m, 0)
                counts[i, j] = c
                if c:
                    h[c] -= 1
            hist.append({v: c for v, c in h.items() if c})
        col = lambda f, t: np.array([f(r) for r in rows], t)
        box = np.array([[r.x0, r.x1, r.y0, r.y1] for r in rows], np.float64).reshape(-1, 4)
        return Nodes(col(lambda r: r.node_id, np.int64), col(lambda r: -1 if r.parent_id is None else r.parent_id, np.int64), box, col(lambda r: r.cnt, np.int64), counts, hist, col(lambda r: r.min_len or 0, np.int64), col(lambda r: r.max_len or 0, np.int64))

    def _touch(self, level: int, ids: np.ndarray, entries: np.ndarray) -> None:
        """Log opened nodes: the page of an inner node holds its children's boxes and counts, that of a leaf its objects."""
        with self.lock:
            self.pages.touch(level, ids, pages(entries, 16 if level > 1 else 8 * entries))
            if level == 1:
                self.objects_read += int(entries.sum())

    def open_leaves(self, leaves: np.ndarray) -> None:
        """Notes leaves as opened whose objects Spark looks at."""
        self._touch(1, leaves, self.sizes[leaves])

    def _seen(self, level: int, nodes: Nodes) -> Nodes:
        if level == 1:
            self.sizes[nodes.ids] = nodes.cnt
        return nodes

    def root(self) -> Nodes:
        level = self.tree.height
        return self._seen(level, self.kept[level] if self.kept is not None else self._nodes(self.view.where(F.col("level") == level).collect()))

    def children(self, level: int, parents: np.ndarray) -> Nodes:
        """Nodes of ``level`` under the given parents, which are opened."""
        if len(parents) * self.tree.capacity > FRONTIER_LIMIT:
            raise FrontierTooLarge(f"{len(parents)} nodes to open")
        if self.kept is not None:
            own = self.kept[level]
            nodes = own.take(np.flatnonzero(np.isin(own.parents, parents)))
        else:
            nodes = self._nodes(self.view.where((F.col("level") == level) & F.col("parent_id").isin(parents.tolist())).collect())
        self._touch(level + 1, *np.unique(nodes.parents, return_counts=True))
        return self._seen(level, nodes)

    def distances(self, nodes: Nodes) -> tuple[np.ndarray, np.ndarray]:
        q = self.ctx.question.query
        return box_distances(nodes.box, q.x, q.y, self.ctx.corpus.space)

    def objects(self, leaves: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(bits, length, distance) of the objects of some leaves, which are opened."""
        if self.held is not None:
            leaf, b, n, d = self.held
            leaves = np.asarray(leaves).astype(leaf.dtype)  # of one type, or all of the leaf numbers would be cast
            lo, hi = np.searchsorted(leaf, leaves), np.searchsorted(leaf, leaves, side="right")
            size = hi - lo
            rows = np.repeat(lo - (np.cumsum(size) - size), size) + np.arange(size.sum())
            leaf, b, n, d = leaf[rows], b[rows], n[rows].astype(np.int64), d[rows]
        else:
            t = self.of_leaves(self.leaves, leaves).toArrow()
            leaf, b, n, d = (t[c].to_numpy() for c in ("leaf_id", "b", "doc_len", "d"))
        self._touch(1, *np.unique(leaf, return_counts=True))
        return b, n, d

    def near_objects(self, leaves: np.ndarray) -> tuple[np.ndarray, ...] | None:
        """As ``objects``, of leaves that first waves ask for again and again: kept up to ``OBJECT_LIMIT`` objects, None beyond it."""
        with self.lock:
            new = np.array([i for i in leaves.tolist() if i not in self.near], np.int64)
            if self.sizes[new].sum() + sum(len(v[0]) for v in self.near.values()) > OBJECT_LIMIT:
                return None
            if len(new):
                t = self.of_leaves(self.leaves, new).toArrow().sort_by("leaf_id")
                ids, at = np.unique(t["leaf_id"].to_numpy(), return_index=True)
                cols = [np.split(t[c].to_numpy(), at[1:]) for c in ("b", "doc_len", "d")]
                self.near.update((i, own) for i, *own in zip(ids.tolist(), *cols))
        self.open_leaves(leaves)
        return tuple(np.concatenate(c) for c in zip(*(self.near[i] for i in leaves.tolist())))

    def tally(self, masks: np.ndarray, leaves: list[np.ndarray]) -> np.ndarray:
        """How many objects of each mask's own leaves beat each missing object (masks x missing): a job for 64 masks."""
        out = np.zeros((len(masks), len(self.ctx.m_bits)), np.int64)
        for at in range(0, len(masks), 64):
            out[at : at + 64] = self._tally(masks[at : at + 64], leaves[at : at + 64])
        return out

    def _tally(self, masks: np.ndarray, leaves: list[np.ndarray]) -> np.ndarray:
        open_ = np.zeros(self.tree.counts[1], np.uint64)
        for i, own in enumerate(leaves):
            open_[own] |= np.uint64(1 << i)
        asked = np.flatnonzero(open_)
        bars, n, alpha, model = self.ctx.st_missing(masks), self.ctx.n, self.ctx.question.query.alpha, self.ctx.question.model
        shared, masks = self.leaves.sparkSession.sparkContext.broadcast(open_), masks.tolist()

        def run(batches):
            total, tables = np.zeros(bars.shape, np.int64), {}
            for batch in batches:
                leaf, b, length, d = (c.to_numpy() for c in batch.columns)
                own = shared.value[leaf]
                rows = np.flatnonzero(own)
                if not len(rows):
                    continue
                own, b, length, place = own[rows], b[rows], length[rows], alpha * (1.0 - d[rows])
                wide = int(length.max()) + 1
                few = (n + 1) * wide <= 65_536
                for i, mask in enumerate(masks):
                    inter, size = np.bitwise_count(b & mask).astype(np.int64), mask.bit_count()
                    if few:  # of equal matches and length, equal similarity
                        if (i, wide) not in tables:
                            tables[i, wide] = (1.0 - alpha) * similarity_np(np.arange(n + 1)[:, None], np.arange(wide)[None, :], size, model).ravel()
                        st = place + tables[i, wide][inter * wide + length]
                    else:
                        st = place + (1.0 - alpha) * similarity_np(inter, length, size, model)
                    mine = (own >> np.uint64(i)) & np.uint64(1) > 0
                    for j, bar in enumerate(bars[i]):
                        total[i, j] += np.count_nonzero((st > bar) & mine)
            at = np.flatnonzero(total)
            yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total.ravel()[at])], ["cell", "n"])

        objects = self.of_leaves(self.leaves, asked) if len(asked) <= 1024 else self.leaves
        out = np.zeros(bars.size, np.int64)
        for r in objects.select("leaf_id", "b", "doc_len", "d").mapInArrow(run, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).collect():
            out[r.cell] = r.n
        shared.destroy()
        return out.reshape(bars.shape)

    def of_leaves(self, objects: DataFrame, leaves: np.ndarray) -> DataFrame:
        """The rows of some leaves; however many these are, each row is looked up once."""
        if len(leaves) <= 1024:
            return objects.where(F.col("leaf_id").isin(np.asarray(leaves).tolist()))
        asked = objects.sparkSession.createDataFrame(pa.table({"leaf_id": np.asarray(leaves, np.int64)}))
        return objects.join(F.broadcast(asked), "leaf_id", "left_semi")

    def dominators(self, leaves: np.ndarray, sizes: np.ndarray, mask: int, rows: int = 0) -> tuple[np.ndarray, tuple[np.ndarray, ...]]:
        """How many objects of some leaves, which are opened, beat each missing object, counted by Spark; and up to ``rows`` of them."""
        q, model = self.ctx.question.query, self.ctx.question.model
        text = similarity(F.bit_count(F.col("b").bitwiseAND(F.lit(int(mask)).cast("long"))), F.col("doc_len"), F.lit(int(mask).bit_count()), model)
        bars = [float(v) for v in self.ctx.st_missing([mask])[0]]
        scored = self.of_leaves(self.leaves, leaves).withColumn("st", blend(F.col("d"), text, q.alpha)).where(F.col("st") > F.lit(min(bars)))
        found = scored.agg(*[F.count_if(F.col("st") > F.lit(v)).alias(f"c{i}") for i, v in enumerate(bars)]).first()
        self._touch(1, leaves, sizes)
        some = scored.select("b", "doc_len", "d").limit(rows).toArrow() if rows and any(found) else None
        return np.array(list(found), np.int64), tuple(some[c].to_numpy() if some is not None else np.zeros(0) for c in ("b", "doc_len", "d"))

    def stats(self) -> dict[str, float]:
        return {"nodes": self.pages.nodes, "pages": self.pages.asked, "ios": self.pages.reads, "objects": self.objects_read}


class PageBuffer:
    """Page reads through a buffer that evicts the least recently used node (4 MB of 4 KB pages)."""

    def __init__(self, room: int = 1024):
        self.room, self.held = room, OrderedDict()
        self.used = self.nodes = self.asked = self.reads = 0

    def touch(self, level: int, ids: np.ndarray, sizes: np.ndarray) -> None:
        """Reads different nodes of a level in turn."""
        self.nodes += len(ids)
        self.asked += int(sizes.sum())
        since = np.cumsum(sizes)
        whole = int(np.searchsorted(since, self.room, side="right")) + 1  # with so many read, none from before is left
        last = min(int(np.searchsorted(since, since[-1] - self.room)) + 1, len(ids) - 1) if len(ids) else 0  # what stays at the end
        for i, size in zip(ids[:whole].tolist(), sizes[:whole].tolist()):
            self._read((level, i), size)
        if whole < last:
            self.reads += int(sizes[whole:last].sum())
            self.held.clear()
            self.used = 0
        for i, size in zip(ids[max(whole, last) :].tolist(), sizes[max(whole, last) :].tolist()):
            self._read((level, i), size)

    def _read(self, node: tuple[int, int], size: int) -> None:
        if node in self.held:
            self.held.move_to_end(node)
            return
        self.reads += size
        self.held[node] = size
        self.used += size
        while self.used > self.room and len(self.held) > 1:
            self.used -= self.held.popitem(last=False)[1]


def page_reads(log: list[tuple[int, int, int]], buffer_pages: int = 1024) -> int:
    """Page reads of an access log (level, node, pages)."""
    buffer = PageBuffer(buffer_pages)
    for level, node, size in log:
        buffer.touch(level, np.array([node]), np.array([size]))
    return buffer.reads
