"""Worked examples and properties of the scalar pieces."""

import math

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from absentia.functions import bounds
from absentia.functions import candidates as cand
from absentia.functions.bounds import Nodes
from absentia.functions.penalty import k_prime, penalty, rank_limit, text_cost
from absentia.functions.scoring import blend_np, similarity_np
from absentia.plans.context import exact_cuts
from absentia.types import Question, QuestionError, SpatialQuery


def test_worked_table():
    """Four objects of which m is missed by a top-1 query on t1, t2 (worked example: penalties of the refinements)."""
    docs = {"m": {"t2", "t3"}, "a": {"t1", "t2"}, "b": {"t1", "t2", "t3"}, "c": {"t1", "t2"}}
    near = {"m": 0.7, "a": 0.6, "b": 0.1, "c": 0.9}
    expected = {"t2,t3": (1, 1 / 3), "t1,t2,t3": (2, 5 / 12), "t2": (2, 5 / 12), "t1,t2": (3, 1 / 2), "t3": (1, 1 / 2), "t1,t3": (2, 7 / 12), "": (2, 7 / 12), "t1": (3, 2 / 3)}
    members, mask0 = cand.universe(("t1", "t2"), [sorted(docs["m"])])
    assert members == ("t1", "t2", "t3") and mask0 == 3
    for words, (rank, cost) in expected.items():
        s = {w for w in words.split(",") if w}
        score = {o: blend_np(1 - near[o], similarity_np(len(docs[o] & s), len(docs[o]), len(s)), 0.5) for o in docs}
        assert 1 + sum(v > score["m"] for v in score.values()) == rank
        d = bin(cand.mask_of(s, members) ^ mask0).count("1")
        assert penalty(rank, d, 1, 3, 3, 0.5) == pytest.approx(cost, abs=1e-9)


def test_rank_limit_example():
    assert rank_limit(0.5, 4, 5, 10, 10, 0.5) == 8  # normalised edit 0.4
    assert rank_limit(0.5, 4, 5, 10, 10, 0.0) == math.inf
    assert rank_limit(0.1, 9, 5, 10, 10, 0.5) == -1
    assert k_prime(3, 10) == 10 and k_prime(13, 10) == 13
    assert text_cost(1, 4, 0.5) == 0.125


def test_bound_example():
    counts = {"t1": 8, "t2": 3, "t3": 7, "t4": 2, "t5": 1}
    assert bounds.maxdom_iterative(counts, 8, {"t3", "t4"}, 0.395) == 6
    ratios = []
    for a in (8, 7):
        hit = sum(min(c, a) for t, c in counts.items() if t in ("t3", "t4"))
        miss = sum(max(0, c - (8 - a)) for t, c in counts.items() if t not in ("t3", "t4"))
        ratios.append(hit / (2 * a + miss))
    assert ratios == pytest.approx([9 / 28, 9 / 23])


def _node(docs, members):
    counts = np.array([[sum(t in d for d in docs) for t in members]])
    other: dict[str, int] = {}
    for d in docs:
        for t in d:
            if t not in members:
                other[t] = other.get(t, 0) + 1
    hist: dict[int, int] = {}
    for c in other.values():
        hist[c] = hist.get(c, 0) + 1
    lens = [len(d) for d in docs if d]
    return Nodes(np.array([0]), np.array([-1]), np.zeros((1, 4)), np.array([len(docs)]), counts, [hist], np.array([min(lens, default=0)]), np.array([max(lens, default=0)])), other


@settings(max_examples=150, deadline=None)
@given(st.lists(st.sets(st.sampled_from("abcdefgh"), max_size=6), min_size=1, max_size=9), st.integers(0, 15), st.floats(-0.5, 2.2), st.sampled_from(["jaccard", "dice", "cosine"]))
def test_dominator_bounds_hold(docs, mask, limit, model):
    members = ("a", "b", "c", "d")
    node, other = _node(docs, members)
    s = bounds.member_bits(np.array([mask]), 4)
    asked = {m for i, m in enumerate(members) if mask >> i & 1}
    truth = sum(bool(similarity_np(len(d & asked), len(d), len(asked), model) > limit) for d in docs)
    hi = int(bounds.maxdom(node, np.array([0]), s, np.array([limit]), model)[0])
    lo = int(bounds.mindom(node, np.array([0]), s, np.array([limit]), model)[0])
    assert lo <= truth <= hi
    if model == "jaccard" and limit > 0.0:
        counts = dict(zip(members, node.counts[0].tolist())) | other
        assert hi == bounds.maxdom_iterative(counts, len(docs), asked, limit - bounds.SLACK)


@settings(max_examples=100, deadline=None)
@given(st.lists(st.sets(st.sampled_from("abcdefgh"), max_size=6), min_size=1, max_size=9), st.integers(0, 15), st.sampled_from(["jaccard", "dice", "cosine"]))
def test_score_bound_holds(docs, mask, model):
    members = ("a", "b", "c", "d")
    node, _ = _node(docs, members)
    asked = {m for i, m in enumerate(members) if mask >> i & 1}
    up = bounds.st_upper(node, np.array([0.3]), np.array([mask]), 0.5, model)[0, 0]
    assert all(blend_np(0.3, similarity_np(len(d & asked), len(d), len(asked), model), 0.5) <= up + 1e-12 for d in docs)


@settings(max_examples=100, deadline=None)
@given(st.floats(0, 1), st.floats(0, 1), st.floats(0.05, 0.95), st.floats(0, 1))
def test_cuts_are_exact(text, bar, alpha, d):
    cut = float(exact_cuts(np.array([text]), np.array([bar]), alpha)[0])
    for x in (d, cut, np.nextafter(cut, 0), np.nextafter(cut, 2)):
        if x >= 0:
            assert bool(blend_np(x, text, alpha) > bar) == (x < cut)


def test_best_t_equals_enumeration():
    rng = np.random.default_rng(0)
    for _ in range(60):
        n = int(rng.integers(1, 9))
        w = np.round(rng.normal(size=n), 1)
        mask0 = int(rng.integers(0, 1 << n))
        masks = np.arange(1 << n)
        p = cand.total_particularity(masks, mask0, w)
        full = masks[np.lexsort((masks, np.bitwise_count(masks ^ mask0), -p))]
        t = int(rng.integers(1, (1 << n) + 1))
        assert cand.best_t(n, mask0, w, t).tolist() == full[:t].tolist()


def test_bad_questions():
    q = SpatialQuery(0, 0, ("a",), 1, 0.5)
    for bad in (lambda: SpatialQuery(0, 0, ("a",), 1, 1.0).validate(), lambda: SpatialQuery(0, 0, ("a", "a")).validate(), lambda: SpatialQuery(0, 0, (), 0).validate(), lambda: Question(q, ()).validate(), lambda: Question(q, (1,), 1.5).validate(), lambda: Question(q, (1,), 0.5, "x").validate()):
        with pytest.raises(QuestionError):
            bad()
