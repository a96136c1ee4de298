"""Bounds on scores and on numbers of dominators in an index node.

A node holds cnt objects in a box; c[t] of them carry keyword t of the universe, and the rest of its keywords
are known by how many have which count.  For a keyword set S and an object m, an object beats m only if its
similarity exceeds L (taking the nearest place of the box) and surely does if it exceeds H (taking the
farthest).  How many objects can exceed L, and how many can fail H, follows from the counts alone.
"""

from __future__ import annotations

from dataclasses import InitVar, dataclass

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from .scoring import Space, similarity_np

SLACK = 1e-9


# ---------------------------------------------------------------- distance of a point and a box


def mindist(x0: Column, x1: Column, y0: Column, y1: Column, qx: float, qy: float, space: Space) -> Column:
    w, h, d = space.scale
    dx = F.greatest(x0 - F.lit(qx), F.lit(qx) - x1, F.lit(0.0)) / F.lit(w)
    dy = F.greatest(y0 - F.lit(qy), F.lit(qy) - y1, F.lit(0.0)) / F.lit(h)
    return F.sqrt(dx * dx + dy * dy) / F.lit(d)


def maxdist(x0: Column, x1: Column, y0: Column, y1: Column, qx: float, qy: float, space: Space) -> Column:
    w, h, d = space.scale
    dx = F.greatest(F.abs(x0 - F.lit(qx)), F.abs(x1 - F.lit(qx))) / F.lit(w)
    dy = F.greatest(F.abs(y0 - F.lit(qy)), F.abs(y1 - F.lit(qy))) / F.lit(h)
    return F.sqrt(dx * dx + dy * dy) / F.lit(d)


def box_distances(box: np.ndarray, qx: float, qy: float, space: Space) -> tuple[np.ndarray, np.ndarray]:
    """Nearest and farthest normalised distance of rows (x0, x1, y0, y1)."""
    w, h, d = space.scale
    x0, x1, y0, y1 = box.T
    dx, dy = np.maximum(np.maximum(x0 - qx, qx - x1), 0) / w, np.maximum(np.maximum(y0 - qy, qy - y1), 0) / h
    fx, fy = np.maximum(np.abs(x0 - qx), np.abs(x1 - qx)) / w, np.maximum(np.abs(y0 - qy), np.abs(y1 - qy)) / h
    return np.sqrt(dx * dx + dy * dy) / d, np.sqrt(fx * fx + fy * fy) / d


# ---------------------------------------------------------------- node summaries


@dataclass
class Nodes:
    """Nodes as seen by one question: counts of the universe's keywords, and histograms of the others' counts."""

    ids: np.ndarray
    parents: np.ndarray
    box: np.ndarray  # x0, x1, y0, y1
    cnt: np.ndarray
    counts: np.ndarray  # nodes x universe
    hist: InitVar[list[dict[int, int]]]
    min_len: np.ndarray
    max_len: np.ndarray

    def __post_init__(self, hist):
        value = [sorted(h) for h in hist]
        size = np.array([len(v) for v in value], np.int64)
        self._fill(size, np.array([v for vs in value for v in vs], np.int64), np.array([h[v] for h, vs in zip(hist, value) for v in vs], np.int64))

    def _fill(self, size: np.ndarray, flat: np.ndarray, many: np.ndarray) -> None:
        """The histograms as arrays: each node's number of entries, then all counts and how many keywords have them."""
        big = np.int64(1) << 40
        owner = np.repeat(np.arange(len(size)), size)
        self._size, self._flat, self._many = size, flat, many
        self._keys, self._big = owner * big + flat, big
        self._n = np.concatenate([[0], np.cumsum(many)])
        self._nv = np.concatenate([[0], np.cumsum(many * flat)])
        self._end = np.cumsum(size)
        self.total = self._nv[self._end] - self._nv[self._end - size]
        full = np.searchsorted(self._keys, np.arange(len(size)) * big + self.cnt)
        hit = (full < self._end) if len(size) else np.zeros(0, bool)
        self.other_full = np.where(hit, np.append(many, 0)[np.minimum(full, len(many))] * (np.append(flat, -1)[np.minimum(full, len(flat))] == self.cnt), 0)

    def __len__(self) -> int:
        return len(self.ids)

    def above(self, node: np.ndarray, x: np.ndarray) -> np.ndarray:
        """Sum over the other keywords of max(0, count - x)."""
        at = np.searchsorted(self._keys, node * self._big + x, side="right")
        end = self._end[node]
        at = np.minimum(np.maximum(at, 0), end)
        return (self._nv[end] - self._nv[at]) - x * (self._n[end] - self._n[at])

    def take(self, rows: np.ndarray) -> Nodes:
        out = object.__new__(Nodes)
        for name in ("ids", "parents", "box", "cnt", "counts", "min_len", "max_len"):
            setattr(out, name, getattr(self, name)[rows])
        size = self._size[rows]
        at = np.repeat(self._end[rows] - np.cumsum(size), size) + np.arange(size.sum())
        out._fill(size, self._flat[at], self._many[at])
        return out


def member_bits(masks: np.ndarray, n: int) -> np.ndarray:
    """masks x n matrix of 0/1."""
    return (np.asarray(masks, np.int64)[:, None] >> np.arange(n)) & 1


def st_upper(nodes: Nodes, near: np.ndarray, masks: np.ndarray, alpha: float, model: str = "jaccard") -> np.ndarray:
    """Best score any object of each node can have under each mask (nodes x masks)."""
    n = nodes.counts.shape[1]
    s = member_bits(masks, n)
    union, full = (nodes.counts > 0).astype(np.int64), (nodes.counts == nodes.cnt[:, None]).astype(np.int64)
    size = s.sum(1)
    top = union @ s.T
    common = full @ s.T
    if model == "jaccard":
        bottom = full.sum(1)[:, None] + nodes.other_full[:, None] + size[None, :] - common
        text = np.where(top > 0, np.minimum(1.0, top / np.maximum(bottom, 1)), 0.0)
    else:  # an object's length is at least that of the common keywords and of its matches
        own = np.maximum(np.maximum(full.sum(1) + nodes.other_full, nodes.min_len)[:, None], 1)
        if model == "dice":
            text = np.minimum(1.0, 2.0 * top / np.maximum(np.maximum(own, top) + size[None, :], 1))
        else:
            text = np.minimum(1.0, top / np.sqrt(np.maximum(np.maximum(own, top) * size[None, :], 1)))
        text = np.where(top > 0, text, 0.0)
    return alpha * (1.0 - near[:, None]) + (1.0 - alpha) * text


def tsim_lower(near: Column, m_dist: float, m_tsim: Column, alpha: float) -> Column:
    """Similarity an object of the node must exceed to beat m."""
    return F.lit(alpha / (1.0 - alpha)) * (near - F.lit(m_dist)) + m_tsim


def pseudo_tsim(counts: np.ndarray, others: int, s: np.ndarray, cnt: int) -> float:
    """Similarity of a node's keyword multiset to S repeated cnt times: a whole node of dominators reaches their threshold."""
    inside = float((counts * s).sum())
    outside = float((counts * (1 - s)).sum()) + others
    bottom = cnt * float(s.sum()) + outside
    return inside / bottom if bottom else 0.0


# ---------------------------------------------------------------- numbers of dominators


def _sums(nodes: Nodes, node: np.ndarray, s: np.ndarray, a: np.ndarray) -> tuple[np.ndarray, ...]:
    """For a objects of each node: most and least matches (with S), and least and most other keywords."""
    c, cnt = nodes.counts[node], nodes.cnt[node]
    most, least = np.minimum(c, a[:, None]), np.maximum(0, c - (cnt - a)[:, None])
    inter_hi, inter_lo = (most * s).sum(1), (least * s).sum(1)
    out_lo = (least * (1 - s)).sum(1) + nodes.above(node, cnt - a)
    out_hi = (most * (1 - s)).sum(1) + nodes.total[node] - nodes.above(node, a)
    return inter_hi, inter_lo, out_lo, out_hi


def _largest(accepts, cnt: np.ndarray) -> np.ndarray:
    """Largest a in [0, cnt] that ``accepts`` (a, rows) takes; accepted values run from 0 without a gap.

    Most pairs are all or nothing, so both ends are tried before the others are bisected.
    """
    out = np.zeros_like(cnt)
    rows = np.flatnonzero(cnt > 0)
    whole = accepts(cnt[rows], rows)
    out[rows[whole]] = cnt[rows[whole]]
    rows = rows[~whole]
    rows = rows[accepts(np.ones_like(rows), rows)]
    lo, hi = np.ones_like(rows), cnt[rows] - 1
    while len(rows):
        out[rows] = lo
        open_ = lo < hi
        rows, lo, hi = rows[open_], lo[open_], hi[open_]
        mid = (lo + hi + 1) >> 1
        ok = accepts(mid, rows) if len(rows) else mid > 0
        lo, hi = np.where(ok, mid, lo), np.where(ok, hi, mid - 1)
    return out


def maxdom(nodes: Nodes, node: np.ndarray, s: np.ndarray, low: np.ndarray, model: str = "jaccard") -> np.ndarray:
    """Most objects of the node that can have a similarity above ``low``; pairs (node, row of s, low)."""
    low, size, cnt = low - SLACK, s.sum(1), nodes.cnt[node]
    if model == "dice":  # increasing in Jaccard: D = 2J / (1 + J)
        none, low = low >= 2.0, np.where(low < 2.0, low / np.maximum(2.0 - low, 1e-12), 0.0)
        low = np.where(low < 0, -1.0, low)
    kappa = low * np.sqrt(size / np.maximum(nodes.max_len[node], 1)) if model == "cosine" else None

    def accepts(a, rows):
        hi, _, out_lo, _ = _sums(nodes, node[rows], s[rows], a)
        if model == "cosine":
            return (hi * (1.0 - kappa[rows]) >= kappa[rows] * out_lo) & (kappa[rows] < 1.0)
        return hi >= low[rows] * (size[rows] * a + out_lo)

    found, open_ = cnt.copy(), np.flatnonzero(low >= 0)
    found[open_] = _largest(lambda a, rows: accepts(a, open_[rows]), cnt[open_])
    if model == "cosine":
        return np.where((size == 0) & (low >= 0), 0, found)
    return np.where(none, 0, found) if model == "dice" else found


def mindom(nodes: Nodes, node: np.ndarray, s: np.ndarray, high: np.ndarray, model: str = "jaccard") -> np.ndarray:
    """Fewest objects of the node that must have a similarity above ``high``."""
    high, size, cnt = high + SLACK, s.sum(1), nodes.cnt[node]
    if model == "dice":
        all_fail = high >= 2.0
        high = np.where(high < 0, -1.0, np.where(high < 2.0, high / np.maximum(2.0 - high, 1e-12), 1e12))
    kappa = high * np.sqrt(size / np.maximum(nodes.min_len[node], 1)) if model == "cosine" else None

    def accepts(b, rows):
        _, lo, _, out_hi = _sums(nodes, node[rows], s[rows], b)
        if model == "cosine":
            return (kappa[rows] >= 1.0) | (lo * (1.0 - kappa[rows]) <= kappa[rows] * out_hi)
        return lo <= high[rows] * (size[rows] * b + out_hi)

    found, open_ = cnt.copy(), np.flatnonzero(high >= 0)
    found[open_] = cnt[open_] - _largest(lambda b, rows: accepts(b, open_[rows]), cnt[open_])
    if model == "cosine":
        return np.where((high >= 0) & (size == 0), 0, found)
    return np.where(all_fail, 0, found) if model == "dice" else found


def maxdom_iterative(counts: dict[str, int], cnt: int, s: set[str], low: float) -> int:
    """Plain reference of maxdom for one node: try each number of objects from the top, packing matches densest.

    Used by tests; the closed form above finds the same by bisection.
    """
    for a in range(cnt, 0, -1):
        hit = sum(min(c, a) for t, c in counts.items() if t in s)
        miss = sum(max(0, c - (cnt - a)) for t, c in counts.items() if t not in s)
        if hit >= low * (len(s) * a + miss):
            return a
    return 0


def box_kernel(nodes: Nodes, near: np.ndarray, far: np.ndarray, masks: np.ndarray, m_bits: int, m_len: int, m_dist: float, alpha: float, model: str, tile: int = 60_000) -> tuple[np.ndarray, np.ndarray]:
    """(most, fewest) dominators of m in every node under every mask; worked off in tiles of pairs."""
    n = nodes.counts.shape[1]
    s_all = member_bits(masks, n)
    inter = np.bitwise_count(np.asarray(masks, np.int64) & m_bits)
    text = similarity_np(inter, m_len, s_all.sum(1), model)
    ratio = alpha / (1.0 - alpha)
    k, c = len(nodes), len(masks)
    hi, lo = np.zeros(k * c, np.int64), np.zeros(k * c, np.int64)
    for at in range(0, k * c, tile):
        pair = np.arange(at, min(at + tile, k * c))
        node, mask = pair // c, pair % c
        low, high = ratio * (near[node] - m_dist) + text[mask], ratio * (far[node] - m_dist) + text[mask]
        hi[pair] = maxdom(nodes, node, s_all[mask], low, model)
        lo[pair] = mindom(nodes, node, s_all[mask], high, model)
    return hi.reshape(k, c), np.minimum(lo, hi).reshape(k, c)
