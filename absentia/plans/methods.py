"""The answering methods.

seq_plain    one ranked query per candidate keyword set
seq_pruned   the same with early stop, enumeration order with early end, cached dominators, and threads
bound_prune  all candidates of one edit distance bounded together while one pass descends the tree
one_scan     exact ranks of all candidates in one scan of the objects
sampled      any of them over T promising candidates
Every method returns the answer of least (penalty, edits, -particularity, mask).
"""

from __future__ import annotations

import math
import threading
from collections.abc import Callable, Iterator
from concurrent.futures import ThreadPoolExecutor

import numpy as np

from ..functions import bounds
from ..functions import candidates as cand
from ..functions.penalty import penalty, rank_limit, text_cost
from ..functions.scoring import bits_np
from ..index.tree import Tree
from ..types import QuestionError, Refined
from .context import Context, rank_scan, ranks_one_scan
from .reader import FrontierTooLarge, TreeReader


BATCH_LIMIT = 1 << 20
#: Candidates that one job ranks where Spark counts, each over the leaves that its own descent leaves open.
AHEAD = 64


class TooManyCandidates(QuestionError):
    """A batch of one edit distance is larger than BATCH_LIMIT, and a cheaper answer could be in it."""


class Best:
    """The best answer so far, shared by workers; kept by its whole order key, so timing never decides."""

    def __init__(self, ctx: Context, start: Refined):
        self.ctx, self.lock = ctx, threading.Lock()
        self.mask, self.rank = start.mask, start.rank
        self.key = ctx.key(start.mask, start.rank)

    def offer(self, mask: int, rank: int) -> None:
        key = self.ctx.key(mask, rank)
        with self.lock:
            if key < self.key:
                self.key, self.mask, self.rank = key, mask, rank

    @property
    def penalty(self) -> float:
        return self.key[0]


class DominatorCache:
    """Objects that beat a missing object in an earlier query; as many of them are likely to win again."""

    def __init__(self, ctx: Context, policy: str = "union", cap: int = 10_000):
        self.ctx, self.policy, self.cap, self.lock = ctx, policy, cap, threading.Lock()
        self.rows = np.zeros((0, 3))

    def add(self, b: np.ndarray, n: np.ndarray, d: np.ndarray, ids: np.ndarray | None = None) -> None:
        fresh = np.stack([b.astype(np.float64), n.astype(np.float64), d], 1)
        with self.lock:
            if self.policy == "last":
                self.rows = fresh[: self.cap]
            elif len(self.rows) < self.cap:
                # equal rows of different objects can't be told apart, so a union takes the larger multiplicity
                self.rows = _max_union(self.rows, fresh)[: self.cap]

    def count(self, mask: int) -> int:
        """At least so many objects beat the worst-placed missing object under this mask."""
        rows = self.rows
        if not len(rows):
            return 0
        st = self.ctx.st_objects(mask, rows[:, 0].astype(np.int64), rows[:, 1].astype(np.int64), rows[:, 2])
        return int((st[:, None] > self.ctx.st_missing([mask])[0][None, :]).sum(0).max())


def _max_union(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    ua, ca = np.unique(a, axis=0, return_counts=True)
    ub, cb = np.unique(b, axis=0, return_counts=True)
    both, inverse = np.unique(np.concatenate([ua, ub]), axis=0, return_inverse=True)
    n = np.zeros(len(both), np.int64)
    np.maximum.at(n, inverse.ravel(), np.concatenate([ca, cb]))
    return np.repeat(both, n, axis=0)


def rank_until(ctx: Context, reader: TreeReader, mask: int, limit: float | None = None, cache: DominatorCache | None = None, wave: int = 8) -> int | None:
    """Worst rank of the missing objects under a mask, from the tree; None once it is known to exceed ``limit``.

    A node is opened only if its best possible score exceeds the lowest of the missing objects'.  Leaves are
    read in waves by falling bound, so the count of dominators grows fast and an early stop saves reads; a wave has a
    quarter of the leaves read before at least, and without a limit all are read at once.  Where the driver does not
    hold the objects, it keeps those of first waves (``reader.wave`` leaves), which candidates have in common, and Spark
    counts the others, a job a wave.
    """
    bars = ctx.st_missing([mask])[0]
    counts = np.zeros(len(bars), np.int64)
    rows: list[tuple[np.ndarray, ...]] = []
    order, at = open_leaves(ctx, reader, mask), 0
    while at < len(order):
        if limit is None:
            take = len(order)
        else:
            take = max(wave, at // 4) if reader.held is not None else max(reader.wave, 8 * at)
        own = np.sort(order[at : at + take])
        if reader.held is not None:
            objects = reader.objects(own)
        else:
            objects = reader.near_objects(own) if limit is not None and at == 0 else None
        at += take
        if objects is None:
            found, some = reader.dominators(own, reader.sizes[own], mask, cache.cap if cache is not None else 0)
            counts += found
            rows.append(some)
        else:
            b, n, d = objects
            beats = ctx.st_objects(mask, b, n, d)[:, None] > bars[None, :]
            counts += beats.sum(0)
            if cache is not None:
                some = beats.any(1)
                rows.append((b[some], n[some], d[some]))
        if limit is not None and counts.max() >= limit:
            break
    if cache is not None and rows:
        cache.add(*(np.concatenate(c) for c in zip(*rows)))
    worst = int(counts.max()) + 1
    return None if limit is not None and worst > limit else worst


def open_leaves(ctx: Context, reader: TreeReader, mask: int) -> np.ndarray:
    """The leaves that can hold an object that beats a missing one under a mask, by falling bound."""
    low = ctx.st_missing([mask])[0].min()
    nodes, level = reader.root(), reader.tree.height
    while True:
        near, _ = reader.distances(nodes)
        upper = bounds.st_upper(nodes, near, np.array([mask]), ctx.question.query.alpha, ctx.question.model)[:, 0]
        open_ = np.flatnonzero(upper + bounds.SLACK > low)
        if level == 1 or not len(open_):
            return nodes.ids[open_[np.argsort(-upper[open_], kind="stable")]]
        level -= 1
        nodes = reader.children(level, nodes.ids[open_])


def ranks_of(ctx: Context, reader: TreeReader | None, masks: list[int]) -> list[int]:
    """The ranks of some candidates, a ranked query each; where Spark counts, a job has up to ``AHEAD`` of them."""
    if reader is None or reader.held is not None:
        rank = _ranker(ctx, reader)
        return [rank(mask) for mask in masks]
    out: list[int] = []
    for at in range(0, len(masks), AHEAD):
        own, leaves = np.array(masks[at : at + AHEAD], np.int64), []
        for mask in own.tolist():
            leaves.append(np.sort(open_leaves(ctx, reader, mask)))
            reader.open_leaves(leaves[-1])
        out += (reader.tally(own, leaves).max(1) + 1).tolist()
    return out


def _ranker(ctx: Context, reader: TreeReader | None) -> Callable:
    if reader is None:
        return lambda mask, limit=None, cache=None: (lambda r: None if limit is not None and r > limit else r)(int(rank_scan(ctx, mask).max()))
    return lambda mask, limit=None, cache=None: rank_until(ctx, reader, mask, limit, cache)


def seq_plain(ctx: Context, tree: Tree | TreeReader | None = None, masks: np.ndarray | None = None, workers: int = 1) -> Refined:
    """Rank every candidate; with a tree through it, else by scans."""
    reader = TreeReader.of(ctx, tree) if tree is not None else None
    best = Best(ctx, ctx.basic())
    masks = ctx.all_masks() if masks is None else masks

    def work(own: np.ndarray) -> int:
        others = own[own != ctx.mask0].tolist()
        if len(others) < len(own):
            best.offer(ctx.mask0, ctx.r0)
        for mask, rank in zip(others, ranks_of(ctx, reader, others)):
            best.offer(mask, rank)
        return len(own)

    with ThreadPoolExecutor(workers) as pool:
        done = sum(pool.map(work, [masks[k::workers] for k in range(workers)]))
    stats = {"enumerated": done, "ranked": done, "pruned": 0, "stopped": 0} | (reader.stats() if reader else {})
    return ctx.refined(best.mask, best.rank, "seq_plain", stats)


def seq_pruned(ctx: Context, tree: Tree | TreeReader | None = None, masks: np.ndarray | None = None, early_stop: bool = True, order: str = "promising", dominator_cache: bool = True, workers: int = 1, policy: str = "union") -> Refined:
    """Sequential candidates with any of the optimizations.

    early_stop: a ranked query ends once the candidate can't cost as little as the best answer.  order
    "promising" or "ascending": by edit distance, which also ends the enumeration when edits alone cost more;
    "mask": none.  dominator_cache: a candidate goes unranked if cached dominators alone push it past its limit.
    Where Spark counts and neither early stop nor cache makes a rank depend on those before, candidates of equal
    distance, of which none can end the enumeration for the others, are ranked together.
    """
    reader = TreeReader.of(ctx, tree) if tree is not None else None
    rank, best = _ranker(ctx, reader), Best(ctx, ctx.basic())
    cache = DominatorCache(ctx, policy) if dominator_cache else None
    queue = cand.ordered(ctx.all_masks() if masks is None else masks, ctx.mask0, ctx.weights, order).tolist()
    k0, lam, n = ctx.question.query.k, ctx.question.lam, ctx.n
    stats = {"enumerated": 0, "ranked": 0, "pruned": 0, "stopped": 0}
    lock, position, ended = threading.Lock(), [0], [False]
    together, ranks, ranking = reader is not None and reader.held is None and not early_stop and cache is None, {}, threading.Lock()

    def ahead(mask: int, at: int, d: int) -> int:
        with ranking:
            if mask not in ranks:
                next_ = [m for m in queue[at : at + AHEAD] if m not in ranks and m != ctx.mask0 and (order == "mask" or (m ^ ctx.mask0).bit_count() == d)]
                ranks.update(zip(next_, ranks_of(ctx, reader, next_)))
            return ranks[mask]

    def add(name: str) -> None:
        with lock:
            stats[name] += 1

    def work() -> None:
        while True:
            with lock:
                if ended[0] or position[0] >= len(queue):
                    return
                at = position[0]
                mask = queue[at]
                position[0] += 1
            d = int(bits_np(np.array([mask ^ ctx.mask0]))[0])
            cost = text_cost(d, n, lam)
            if order != "mask" and (cost > best.penalty or (cost == best.penalty and d > best.key[1])):
                ended[0] = True
                return
            add("enumerated")
            if mask == ctx.mask0:
                best.offer(mask, ctx.r0)
                continue
            limit = rank_limit(best.penalty, d, k0, ctx.r0, n, lam)
            if limit < 1 and (early_stop or cache is not None):
                add("pruned")
                continue
            if cache is not None and np.isfinite(limit) and cache.count(mask) >= limit:
                add("pruned")
                continue
            r = ahead(mask, at, d) if together else rank(mask, limit if early_stop and np.isfinite(limit) else None, cache)
            add("ranked" if r is not None else "stopped")
            if r is not None:
                best.offer(mask, r)

    if workers == 1:
        work()
    else:
        with ThreadPoolExecutor(workers) as pool:
            for f in [pool.submit(work) for _ in range(workers)]:
                f.result()
    return ctx.refined(best.mask, best.rank, "seq_pruned", stats | (reader.stats() if reader else {}))


class Frontier:
    """The nodes that are still open in a pass, with their bounds for every live candidate and missing object."""

    def __init__(self, live: int, missing: int):
        self.level, self.ids = np.zeros(0, np.int64), np.zeros(0, np.int64)
        self.hi = self.lo = np.zeros((0, live, missing), np.int64)

    def __len__(self) -> int:
        return len(self.ids)

    def add(self, level: int, ids: np.ndarray, hi: np.ndarray, lo: np.ndarray) -> None:
        self.level, self.ids = np.append(self.level, np.full(len(ids), level)), np.append(self.ids, ids)
        self.hi, self.lo = np.concatenate([self.hi, hi]), np.concatenate([self.lo, lo])

    def candidates(self, keep: np.ndarray) -> None:
        self.hi, self.lo = self.hi[:, keep], self.lo[:, keep]

    def drop(self, rows: np.ndarray) -> None:
        stay = np.ones(len(self.ids), bool)
        stay[rows] = False
        self.level, self.ids, self.hi, self.lo = self.level[stay], self.ids[stay], self.hi[stay], self.lo[stay]

    def settled(self) -> np.ndarray:
        """Nodes whose bounds agree for all live candidates."""
        return np.flatnonzero((self.hi == self.lo).all((1, 2)))

    def widest(self, count: int, among: np.ndarray | None = None) -> np.ndarray:
        """The nodes that leave most open."""
        rows = np.arange(len(self)) if among is None else among
        gap = (self.hi[rows] - self.lo[rows]).sum((1, 2))
        return rows[np.argpartition(-gap, count - 1)[:count]] if count < len(gap) else rows

    def shares(self, wave: int) -> np.ndarray:
        """The widest quarter of the inner nodes and half of the leaves: objects are counted before all nodes are bounded, in few jobs."""
        inner, leaves = np.flatnonzero(self.level > 1), np.flatnonzero(self.level == 1)
        return np.concatenate([self.widest(max(16, len(inner) // 4), inner), self.widest(max(wave, len(leaves) // 2), leaves)])


def bound_prune_pass(ctx: Context, reader: TreeReader, masks: np.ndarray, best: Best, multi: str = "per_object", stats: dict | None = None) -> None:
    """One descent for a set of candidates; offers the survivors to ``best``.

    Each candidate has an interval for every missing object's number of dominators: settled nodes count
    exactly, open ones by their bounds.  Wave by wave the open nodes that leave most undecided give way to their
    children, or leaves to their objects; after each wave the intervals shrink, the least upper answer lowers
    the bar, and candidates whose lower answer stands behind it go.  A node whose bounds agree for all
    candidates that are left is settled and never opened, so the fewer are left the fewer nodes are read.
    """
    stats = {} if stats is None else stats
    q, lam, n = ctx.question.query, ctx.question.lam, ctx.n
    alpha, model, m = q.alpha, ctx.question.model, len(ctx.m_bits)
    live = np.asarray(masks, np.int64)
    d, gain = bits_np(live ^ ctx.mask0), cand.total_particularity(live, ctx.mask0, ctx.weights)
    counted = np.zeros((len(live), m), np.int64)
    front = Frontier(len(live), m)
    joint = multi == "paper" and m > 1  # bounds of a node: the largest upper and the least lower over the missing objects

    def bounded(level: int, nodes) -> None:
        near, far = reader.distances(nodes)
        pair = [bounds.box_kernel(nodes, near, far, live, int(ctx.m_bits[j]), int(ctx.m_len[j]), float(ctx.m_dist[j]), alpha, model) for j in range(m)]
        hi, lo = np.stack([p[0] for p in pair], 2), np.stack([p[1] for p in pair], 2)
        if joint:
            hi[:], lo[:] = hi.max(2, keepdims=True), lo.min(2, keepdims=True)
        front.add(level, nodes.ids, hi, lo)

    def costs(ranks: np.ndarray) -> np.ndarray:
        return np.array([penalty(int(r), int(e), q.k, ctx.r0, n, lam) for r, e in zip(ranks, d)])

    def keys(cost: np.ndarray) -> list[tuple]:
        return [(float(c), int(e), -float(g), int(k)) for c, e, g, k in zip(cost, d, gain, live)]

    bounded(reader.tree.height, reader.root())
    while len(live):
        high = (counted + front.hi.sum(0)).max(1) + 1
        low = (counted + front.lo.sum(0)).min(1) + 1 if joint else (counted + front.lo.sum(0)).max(1) + 1
        cost_hi, cost_lo = costs(high), costs(low)
        bar = min([best.key, *keys(cost_hi)])
        keep = np.array([k <= bar for k in keys(cost_lo)])
        if not keep.all():
            stats["pruned"] = stats.get("pruned", 0) + int((~keep).sum())
            live, d, gain, counted, low, high, cost_hi, cost_lo = (x[keep] for x in (live, d, gain, counted, low, high, cost_hi, cost_lo))
            front.candidates(keep)
            if not len(live):
                return
        if not (cost_hi > cost_lo).any():  # costs are exact; only the winner's rank is still open
            order = keys(cost_hi)
            first = order.index(min(order))
            if order[first] >= best.key:
                stats["pruned"] = stats.get("pruned", 0) + len(live)
                return
            stats["pruned"] = stats.get("pruned", 0) + len(live) - 1
            live, d, gain, counted = (x[first : first + 1] for x in (live, d, gain, counted))
            front.candidates(np.array([first]))
        if not joint:
            done = front.settled()
            counted = counted + front.hi[done].sum(0)
            front.drop(done)
        if not len(front):
            break
        if len(front) * len(live) * m > reader.room:
            raise FrontierTooLarge(f"{len(front)} nodes are open for {len(live)} candidates")
        rows = front.widest(max(reader.wave, len(front) // 8)) if reader.held is not None else front.shares(reader.wave)
        level, ids = front.level[rows], front.ids[rows]
        front.drop(rows)
        for one in np.unique(level).tolist():
            own = np.sort(ids[level == one])
            if one > 1:
                bounded(one - 1, reader.children(one - 1, own))
                continue
            if reader.held is None:
                reader.open_leaves(own)
                counted = counted + reader.tally(live, [own] * len(live))
                continue
            b, length, dist = reader.objects(own)
            for i, mask in enumerate(live.tolist()):
                counted[i] += (ctx.st_objects(mask, b, length, dist)[:, None] > ctx.st_missing([mask])[0][None, :]).sum(0)
    stats["ranked"] = stats.get("ranked", 0) + len(live)
    for mask, counts in zip(live.tolist(), counted):
        best.offer(mask, int(counts.max()) + 1)


def _by_distance(ctx: Context, best: Best) -> Iterator[np.ndarray]:
    """All candidates at edit distance 1, 2, ..., while edits alone don't cost more than the best answer."""
    for d in range(1, ctx.n + 1):
        if text_cost(d, ctx.n, ctx.question.lam) > best.penalty:
            return
        if math.comb(ctx.n, d) > BATCH_LIMIT:
            raise TooManyCandidates(f"{math.comb(ctx.n, d)} candidates at distance {d}")
        yield cand.at_distance(ctx.n, ctx.mask0, d)


def bound_prune(ctx: Context, tree: Tree | TreeReader, masks: np.ndarray | None = None, batched: bool = True, workers: int = 1, multi: str = "per_object", chunk: int = 4096) -> Refined:
    """Candidates of growing edit distance, each batch in one pass; ends when edits alone cost more than the best.

    batched=False: all candidates in a single pass.  workers: the batch is split, the bar is shared.
    """
    reader, best = TreeReader.of(ctx, tree), Best(ctx, ctx.basic())
    stats: dict[str, float] = {"enumerated": 0, "ranked": 0, "pruned": 0, "stopped": 0}
    lam, n = ctx.question.lam, ctx.n
    if masks is None:
        batches = _by_distance(ctx, best) if batched else iter([ctx.all_masks()])
    else:
        dist = bits_np(masks ^ ctx.mask0)
        batches = (masks[dist == d] for d in range(0, n + 1)) if batched else iter([masks])
    with ThreadPoolExecutor(max(1, workers)) as pool:
        for own in batches:
            own = own[own != ctx.mask0]
            if not len(own):
                continue
            if batched:
                d = int(bits_np(own[:1] ^ ctx.mask0)[0])
                cost = text_cost(d, n, lam)
                if cost > best.penalty or (cost == best.penalty and d > best.key[1]):
                    break
            stats["enumerated"] += len(own)
            parts = np.array_split(own, max(workers, -(-len(own) // chunk)))
            if workers == 1:
                for p in parts:
                    if len(p):
                        bound_prune_pass(ctx, reader, p, best, multi, stats)
            else:
                counters = [{} for _ in parts]
                for f in [pool.submit(bound_prune_pass, ctx, reader, p, best, multi, s) for p, s in zip(parts, counters) if len(p)]:
                    f.result()
                for s in counters:
                    for k, v in s.items():
                        stats[k] += v
    return ctx.refined(best.mask, best.rank, "bound_prune", stats | reader.stats())


def one_scan(ctx: Context, masks: np.ndarray | None = None) -> Refined:
    masks = ctx.all_masks() if masks is None else masks
    ranks = ranks_one_scan([ctx], [masks])[0].max(1)
    return _pick(ctx, masks, ranks, "one_scan")


def _pick(ctx: Context, masks: np.ndarray, ranks: np.ndarray, method: str, exact: bool = True) -> Refined:
    order = listing(ctx, masks, ranks)
    i = int(order[0])
    return ctx.refined(int(masks[i]), int(ranks[i]), method, {"enumerated": len(masks), "ranked": len(masks), "pruned": 0, "stopped": 0}, exact)


def listing(ctx: Context, masks: np.ndarray, ranks: np.ndarray) -> np.ndarray:
    """Candidates from best to worst."""
    d = bits_np(masks ^ ctx.mask0)
    q = ctx.question.query
    cost = np.array([penalty(int(r), int(e), q.k, ctx.r0, ctx.n, ctx.question.lam) for r, e in zip(ranks, d)])
    return np.lexsort((masks, -cand.total_particularity(masks, ctx.mask0, ctx.weights), d, cost))


def refinements(ctx: Context, limit: int | None = None) -> list[Refined]:
    """The best answers in order."""
    masks = ctx.all_masks()
    ranks = ranks_one_scan([ctx], [masks])[0].max(1)
    return [ctx.refined(int(masks[i]), int(ranks[i]), "one_scan") for i in listing(ctx, masks, ranks)[:limit]]


def answer_batch(contexts: list[Context], at_once: int = 16) -> list[Refined]:
    """Many questions on one corpus, ``at_once`` of them per scan."""
    out = []
    for at in range(0, len(contexts), at_once):
        own = contexts[at : at + at_once]
        masks = [c.all_masks() for c in own]
        out += [_pick(c, m, r.max(1), "batch") for c, m, r in zip(own, masks, ranks_one_scan(own, masks))]
    return out


def sample_masks(ctx: Context, count: int, pick: str = "promising", seed: int = 42) -> np.ndarray:
    """``count`` candidates and the original keywords.

    promising: highest total particularity; ordered: by edit distance, then particularity; random: seeded.
    """
    if pick == "promising":
        chosen = cand.best_t(ctx.n, ctx.mask0, ctx.weights, count)
    elif pick == "ordered":
        chosen, d = np.zeros(0, np.int64), 0
        while len(chosen) < count and d <= ctx.n:
            chosen = np.concatenate([chosen, cand.ordered(cand.at_distance(ctx.n, ctx.mask0, d), ctx.mask0, ctx.weights)])
            d += 1
        chosen = chosen[:count]
    else:
        rng = np.random.default_rng(seed)
        chosen = np.array(rng.choice(1 << ctx.n, size=min(count, 1 << ctx.n), replace=False), np.int64) if ctx.n <= 20 else np.unique(rng.integers(0, 1 << ctx.n, size=count))
    return np.unique(np.append(chosen, ctx.mask0))


def sampled(ctx: Context, count: int, base: str = "one_scan", tree: Tree | TreeReader | None = None, pick: str = "promising", seed: int = 42, **options) -> Refined:
    """A method restricted to a sample of candidates."""
    masks = sample_masks(ctx, count, pick, seed)
    run = {"one_scan": lambda: one_scan(ctx, masks), "seq_plain": lambda: seq_plain(ctx, tree, masks, **options), "seq_pruned": lambda: seq_pruned(ctx, tree, masks, **options), "bound_prune": lambda: bound_prune(ctx, tree, masks, **options)}[base]
    found = run()
    found.exact, found.method = False, f"sampled_{base}"
    return found
