"""All methods give the brute-force answer, on random data and on edge cases."""

import numpy as np
import pytest

from absentia.functions.scoring import space_of
from absentia.index import tree as index
from absentia.operators.topk import Corpus, at_position, rank_all, rank_of, topk_scan
from absentia.plans import methods as M
from absentia.plans import workloads as W
from absentia.plans.context import bind
from absentia.plans.reader import page_reads
from absentia.sources.tables import corpus
from absentia.types import OBJECTS, Question, QuestionError, SpatialQuery


def make(spark, n, seed, words="abcdefghij", same_point=False):
    rng = np.random.default_rng(seed)
    rows = []
    for i in range(n):
        doc = sorted({words[int(j)] for j in rng.integers(0, len(words), size=int(rng.integers(0, 6)))})
        x, y = (0.5, 0.5) if same_point else (float(rng.integers(0, 20)), float(rng.random()))
        rows.append((i, x, y, doc, len(doc)))
    return spark.createDataFrame(rows, OBJECTS)


def every(b, c):
    yield "scan", M.seq_plain(c, None)
    yield "plain", M.seq_plain(c, b.tree)
    for name, r in W.ablation(c, b.tree):
        yield name, r
    yield "ascending", M.seq_pruned(c, b.tree, order="ascending")
    yield "last", M.seq_pruned(c, b.tree, policy="last", workers=3)
    yield "bound", M.bound_prune(c, b.tree)
    yield "single", M.bound_prune(c, b.tree, batched=False)
    yield "paper", M.bound_prune(c, b.tree, multi="paper")
    yield "threads", M.bound_prune(c, b.tree, workers=3)


@pytest.mark.parametrize("seed,capacity,positions,model", [(1, 3, (20,), "jaccard"), (2, 2, (15, 30), "jaccard"), (3, 100, (25,), "dice"), (4, 5, (18, 22), "cosine")])
def test_methods_agree(spark, seed, capacity, positions, model):
    b = W.Bench(spark, make(spark, 60, seed), capacity)
    c = b.question(("a", "b", "z"), positions, 4, model=model)
    want = M.one_scan(c).row()
    brute = brute_force(b, c)
    assert want[:3] == brute[:3] and want[6] == pytest.approx(brute[6])
    for name, r in every(b, c):
        assert r.row() == want, name
        assert r.penalty <= c.question.lam + 1e-12


def brute_force(b, c):
    rows = b.plain.objects.collect()
    q = c.question.query
    w, h, d = b.plain.space.scale
    best = None
    dist = {r.obj_id: float(np.sqrt(((r.x - q.x) / w) ** 2 + ((r.y - q.y) / h) ** 2) / d) for r in rows}
    from absentia.functions.scoring import blend_np, similarity_np

    for mask in c.all_masks().tolist():
        s = {k for i, k in enumerate(c.members) if mask >> i & 1}
        st = {r.obj_id: float(blend_np(dist[r.obj_id], similarity_np(len(s & set(r.doc)), len(r.doc), len(s), c.question.model), q.alpha)) for r in rows}
        rank = max(1 + sum(v > st[m] for v in st.values()) for m in c.question.missing_ids)
        key = c.key(mask, rank)
        if best is None or key < best[0]:
            best = (key, c.refined(mask, rank, "brute").row())
    return best[1]


def test_edges(spark):
    b = W.Bench(spark, make(spark, 40, 9, same_point=True), 4)
    assert b.plain.space.scale[0] == 1.0
    q = SpatialQuery(0.5, 0.5, ("a",), 3, 0.5)
    top = topk_scan(b.plain, q).collect()
    with pytest.raises(QuestionError):
        bind(b.corpus, Question(q, (top[0].obj_id,)))
    with pytest.raises(QuestionError):
        bind(b.corpus, Question(q, (999,)))
    m = at_position(b.plain, q, [39])
    for lam in (0.0, 1.0):
        c = bind(b.corpus, Question(q, tuple(m), lam))
        want = M.one_scan(c).row()
        assert M.bound_prune(c, b.tree).row() == want == M.seq_pruned(c, b.tree).row()
        if lam == 0.0:
            assert want[6] == 0.0 and want[1] == c.mask0


def test_rank_all_and_rank_of(spark):
    b = Corpus.of(make(spark, 50, 5))
    q = SpatialQuery(10.0, 0.5, ("a", "c"), 5, 0.5)
    from absentia.operators.topk import scored

    st = {r.obj_id: r.st for r in scored(b, q).collect()}
    want = {i: 1 + sum(v > s for v in st.values()) for i, s in st.items()}
    assert {r.obj_id: r["rank"] for r in rank_all(b, q).collect()} == want
    assert {r.obj_id: r["rank"] for r in rank_of(b, q, [3, 4]).collect()} == {k: want[k] for k in (3, 4)}


def test_tree_invariants_and_append(spark, tmp_path):
    objs = make(spark, 130, 6)
    first, rest = objs.where("obj_id < 100"), objs.where("obj_id >= 100")
    t = index.build(first, space_of(objs), 4)
    assert all(r.n == 0 for r in index.violations(t).collect())
    grown = index.append(t, rest)
    assert all(r.n == 0 for r in index.violations(grown).collect())
    assert grown.nodes.where(f"level = {grown.height}").agg({"cnt": "sum"}).first()[0] == 130
    index.write(grown, str(tmp_path / "t"))
    again = index.read(spark, str(tmp_path / "t"))
    assert again.kcm.count() == grown.kcm.count() and again.height == grown.height
    other = index.build(objs, capacity=4, curve="str")
    assert all(r.n == 0 for r in index.violations(other).collect())


def test_three_object_tree(spark):
    rows = [(1, 0.0, 0.0, ["Chinese", "restaurant"], 2), (2, 1.0, 1.0, ["restaurant"], 1), (3, 2.0, 0.0, ["Chinese", "restaurant"], 2)]
    t = index.build(spark.createDataFrame(rows, OBJECTS))
    assert {r.keyword: r.n for r in t.kcm.collect()} == {"Chinese": 2, "restaurant": 3} and t.nodes.first().cnt == 3
    sets = index.ui_sets(t).first()
    assert sets.union_set == ["Chinese", "restaurant"] and sets.inter_set == ["restaurant"]


def test_sampling(spark, tiny):
    b = W.Bench(spark, corpus("parts", spark, tiny))
    c = b.question(W.PARTS_WORDS, (20, 51))
    exact = M.one_scan(c).penalty
    for pick in ("promising", "ordered", "random"):
        last = 1.0
        for t in (5, 20, 100):
            found = [M.sampled(c, t, base, b.tree, pick).penalty for base in ("one_scan", "seq_pruned", "bound_prune", "seq_plain")]
            assert len(set(found)) == 1 and exact <= found[0] <= c.question.lam
            if pick != "random":
                assert found[0] <= last
                last = found[0]


def test_fixture_answers(spark, tiny):
    b = W.Bench(spark, corpus("parts", spark, tiny))
    c = b.question(W.PARTS_WORDS)
    assert c.question.missing_ids == (70,) and c.n == 8
    r = M.bound_prune(c, b.tree)
    assert r.penalty == pytest.approx(0.111280488, abs=1e-9) and r.rank == 14 and "Brand#12" in r.keywords
    assert [x.row() for x in M.answer_batch([c, b.question(W.PARTS_WORDS, (31,))])][0] == r.row()


def test_counters(spark, tiny):
    b = W.Bench(spark, corpus("orders", spark, tiny))
    c = b.question(W.ORDERS_WORDS)
    stats = dict((n, r.stats) for n, r in W.ablation(c, b.tree))
    assert stats["stop+order+cache"]["ranked"] <= stats["order"]["ranked"] <= stats["none"]["ranked"]
    assert M.bound_prune(c, b.tree).stats["nodes"] <= stats["none"]["nodes"]
    assert page_reads([(1, 1, 2), (1, 1, 2), (1, 2, 3)], 4) == 5 and page_reads([(1, 1, 2), (1, 2, 3), (1, 1, 2)], 4) == 7


def test_executor_frontier_and_planner(spark, monkeypatch):
    from absentia.plans import planner, reader
    from absentia.plans.distributed import bound_prune_spark

    b = W.Bench(spark, make(spark, 90, 11), 4)
    for positions, model in (((20,), "jaccard"), ((15, 30), "dice")):
        c = b.question(("a", "b"), positions, 4, model=model)
        want = M.one_scan(c).row()
        assert bound_prune_spark(c, b.tree).row() == want
        assert planner.choose(c, b.tree) == "one_scan" and planner.answer(c, b.tree).row() == want
        monkeypatch.setattr(reader, "NODE_LIMIT", 0)
        monkeypatch.setattr(reader, "OBJECT_LIMIT", 0)
        assert M.bound_prune(c, b.tree).row() == want == M.seq_pruned(c, b.tree).row()  # nodes and leaves are fetched by id
        monkeypatch.setattr(reader, "FRONTIER_LIMIT", 8)
        with pytest.raises(reader.FrontierTooLarge):
            M.bound_prune(c, b.tree)
        monkeypatch.undo()


def test_signatures_in_slabs(spark, monkeypatch):
    from absentia.plans import context

    b = W.Bench(spark, make(spark, 70, 13), 4)
    one, two = b.question(("a", "b"), (20,), 4), b.question(("c", "d", "z"), (15, 30), 4, model="dice")
    masks = [c.all_masks() for c in (one, two)]
    want = context.ranks_one_scan([one, two], masks)
    slabs = []
    dealt = context._slabs
    monkeypatch.setattr(context, "_slabs", lambda kinds: (slabs.append(t.num_rows) or t for t in dealt(kinds)))
    for most in (7, 40):
        slabs.clear()
        monkeypatch.setattr(context, "SIGNATURES", most)
        found = context.ranks_one_scan([one, two], masks)
        assert all((w == f).all() for w, f in zip(want, found)) and len(slabs) > 1


def test_many_keywords_are_sampled(spark):
    words = "abcdefghijklmnopqrstuvwxyz"
    b = W.Bench(spark, make(spark, 80, 12, words), 8)
    c = b.question(tuple(words[:22]), (30,), 4)
    from absentia.plans import planner

    assert planner.choose(c, b.tree) == "sampled"
    r = planner.answer(c, b.tree)
    assert not r.exact and r.penalty <= 0.5
    with pytest.raises(QuestionError):
        M.one_scan(c)


def test_bound_prune_reads_less_with_fewer_candidates(spark, tiny):
    b = W.Bench(spark, corpus("orders", spark, tiny), 10, curve="text")
    c = b.question(W.ORDERS_WORDS)
    from absentia.plans.reader import TreeReader

    r = TreeReader(c, b.tree)
    one, plain = M.bound_prune(c, r), M.seq_plain(c, r, workers=3)
    assert one.row() == plain.row() == M.one_scan(c).row() == M.seq_pruned(c, r).row()
    assert one.stats["pruned"] > 0 and one.stats["ranked"] < one.stats["enumerated"] and one.stats["nodes"] < plain.stats["nodes"] / 4
    assert M.bound_prune(c, r).stats == one.stats
    with pytest.raises(ValueError):
        M.bound_prune(b.question(W.ORDERS_WORDS, (31,)), r)


def test_seeded_questions(spark, tiny):
    b = W.Bench(spark, corpus("parts", spark, tiny))
    for m in (1, 3):
        own = W.questions(b, 3, missing=m)
        assert len(own) == 3 and all(len(c.question.missing_ids) == m for c in own)
        assert [c.question.missing_ids for c in own] == [c.question.missing_ids for c in W.questions(b, 3, missing=m)]
    slack = W.bound_slack(b, b.question(W.PARTS_WORDS)).collect()
    assert {r.level for r in slack} == set(range(1, b.tree.height + 1)) and all(r.least_above >= 0 and r.least_below >= 0 for r in slack)


def test_answers_written_and_objects_streamed(spark, tiny, tmp_path):
    from absentia.sources import objects as S

    b = W.Bench(spark, corpus("parts", spark, tiny))
    found = W.answers(spark, [("51", M.one_scan(b.question(W.PARTS_WORDS)))])
    for fmt in ("parquet", "csv", "json", "orc"):
        S.write_refined(found, str(tmp_path / fmt), fmt)
        back = spark.read.format(fmt).schema(found.schema).option("header", True).load(str(tmp_path / fmt))
        assert back.collect() == found.collect()
    b.plain.objects.repartition(3).write.parquet(str(tmp_path / "objects"))
    stream = S.stream_objects(spark, str(tmp_path / "objects"), 1)
    q = stream.writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "state")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert len(q.recentProgress) >= 3 and spark.read.parquet(str(tmp_path / "out")).count() == b.plain.space.n


def test_subset_of_large_ids(spark):
    ids = [0, 1, 999, -7, 8_999_999_007, 9_223_372_036_854_775_807, -9_223_372_036_854_775_808]
    objects = spark.createDataFrame([(i,) for i in ids], "obj_id long")
    for share in (167, 333, 1000):
        want = {i for i in ids if int(np.fmod(abs(i) * 2654435761 % 1000 * (1 if i >= 0 else -1), 1000)) < share} | {999}
        assert {r.obj_id for r in W.subset(objects, share, 999).collect()} == want


def test_objects_beyond_the_limit_are_counted_by_spark(spark, monkeypatch):
    from absentia.plans import reader as R

    b = W.Bench(spark, make(spark, 60, 6), 3)
    c = b.question(("a", "b", "z"), (15, 30), 4)
    masks = c.all_masks()[:3]
    ranks = M.ranks_one_scan([c], [masks])[0].max(1)
    monkeypatch.setattr(R, "OBJECT_LIMIT", 0)
    r = R.TreeReader(c, b.tree)
    assert r.of_leaves(r.leaves, np.arange(5000)).count() == 60
    monkeypatch.setattr(R.TreeReader, "objects", None)  # ranks alone need no object on the driver
    r.wave, cache = 4, M.DominatorCache(c)
    for mask, rank in zip(masks.tolist(), ranks.tolist()):
        assert M.rank_until(c, r, mask, cache=cache) == rank and cache.count(mask) == rank - 1
    assert M.rank_until(c, r, int(masks[1]), int(ranks[1])) == ranks[1]
    assert M.rank_until(c, r, int(masks[1]), int(ranks[1]) - 1) is None


def test_bounds_of_all_nodes_need_no_reader(spark, monkeypatch):
    from absentia.plans import reader as R

    b = W.Bench(spark, make(spark, 60, 6), 3)
    c = b.question(("a", "b", "z"), (15,), 4)
    monkeypatch.setattr(R.TreeReader, "__init__", None)
    rows = W.bounds_and_truth(b, c).collect()
    assert len(rows) == sum(b.tree.counts.values())
    assert all(r.lo <= r.truth <= r.hi and r.best <= r.upper + 1e-9 for r in rows)
    for level in range(1, b.tree.height + 1):
        assert sum(r.truth for r in rows if r.level == level) == c.r0 - 1


def test_workloads_read_a_question_once(monkeypatch):
    class Stub:
        spark = tree = None

        def question(self, words):
            return "question"

    built = []
    monkeypatch.setattr(W, "TreeReader", lambda c, t: built.append(c) or len(built))
    monkeypatch.setattr(W, "answers", lambda spark, rows: rows)
    for name in (*W.THREADED, "seq_pruned"):
        monkeypatch.setattr(W.M, name, lambda c, t, **kw: t)
    assert [r for _, r in W.w7_answers(Stub())] == [1] * 12 and [r for _, r in W.w8_answers(Stub())] == [2] * 8


def test_topk_of_objects_beyond_the_limit(spark, monkeypatch):
    from absentia.plans import reader as R
    from absentia.plans import retrieval

    b = W.Bench(spark, make(spark, 60, 6), 3)
    q = SpatialQuery(*b.plain.space.centre, ("a", "b"), 7, 0.5)
    want = [r.obj_id for r in topk_scan(b.plain, q).collect()]
    monkeypatch.setattr(R, "OBJECT_LIMIT", 0)
    monkeypatch.setattr(R, "NODE_LIMIT", 0)
    monkeypatch.setattr(retrieval, "FRONTIER_LIMIT", 6)
    monkeypatch.setattr(R.TreeReader, "objects", None)  # Spark gives the best of a wave
    assert [r.obj_id for r in retrieval.topk_index(b, q).collect()] == want


def test_answers_beyond_the_driver(spark, monkeypatch):
    from absentia.plans import planner, reader

    b = W.Bench(spark, make(spark, 60, 6), 3)
    c = b.question(("a", "b", "z"), (15,), 4)
    monkeypatch.setattr(planner, "FRONTIER_LIMIT", 10)
    monkeypatch.setattr(reader, "FRONTIER_LIMIT", 10)
    assert planner.pruned(c, b.tree).row() == M.one_scan(c).row()


def test_measures_rank_every_candidate(spark, monkeypatch):
    """However long it takes: a thousand seconds pass with every look at the clock."""
    import itertools
    import time

    from absentia import registry as R

    b = W.Bench(spark, make(spark, 60, 1), 3)
    c, found = b.question(("a", "b", "z"), (20,), 4), {}
    monkeypatch.setattr(R, "_bench", lambda *_: b)
    monkeypatch.setattr(W, "settings", lambda *_: {"3": [c]})
    monkeypatch.setattr(W, "report", lambda rows: rows)
    with monkeypatch.context() as clock:
        clock.setattr(time, "time", itertools.count(0, 1000).__next__)
        found = {r.method: r for r in R.QUERIES["w1_measures"](spark, "").collect()}
    assert set(found) == set(W.METHODS) and all(r.exact for r in found.values())
    assert found["seq_plain"].enumerated == found["seq_plain"].ranked == 2**c.n and found["seq_plain"].mask == found["one_scan"].mask


@pytest.mark.parametrize("model", ["jaccard", "cosine"])
def test_candidates_share_jobs_beyond_the_driver(spark, monkeypatch, model):
    """Ranks of many candidates from one job, equal answers and equal work to those with the objects on the driver."""
    from absentia.plans import reader as R

    b = W.Bench(spark, make(spark, 120, 21), 3)
    c = b.question(("a", "b", "z"), (15, 30), 4, model=model)
    held = R.TreeReader(c, b.tree)
    monkeypatch.setattr(R, "OBJECT_LIMIT", 0)
    r, jobs, tally = R.TreeReader(c, b.tree), [], R.TreeReader._tally
    monkeypatch.setattr(R.TreeReader, "_tally", lambda self, masks, leaves: jobs.append(len(masks)) or tally(self, masks, leaves))
    monkeypatch.setattr(R.TreeReader, "objects", None)
    monkeypatch.setattr(R.TreeReader, "dominators", None)
    masks = c.all_masks().tolist()
    assert M.ranks_of(c, r, masks) == M.ranks_one_scan([c], [np.array(masks)])[0].max(1).tolist()
    assert len(jobs) == -(-len(masks) // 64)
    monkeypatch.undo()
    for run in (lambda t: M.seq_plain(c, t), lambda t: M.seq_pruned(c, t, early_stop=False, order="mask", dominator_cache=False), lambda t: M.seq_pruned(c, t, early_stop=False, dominator_cache=False)):
        one, two = run(held), run(r)
        assert one.row() == two.row() == M.one_scan(c).row()
        assert all(one.stats[k] == two.stats[k] for k in ("enumerated", "ranked", "nodes", "pages", "objects"))
    assert M.seq_plain(c, held, workers=1).stats == M.seq_plain(c, r, workers=1).stats
    assert M.bound_prune(c, r).row() == M.seq_pruned(c, r).row() == M.one_scan(c).row() == M.seq_pruned(c, r, early_stop=False, dominator_cache=False, workers=3).row()


def test_first_waves_are_read_once(spark, monkeypatch):
    from absentia.plans import reader as R

    b = W.Bench(spark, make(spark, 120, 21), 3)
    c = b.question(("a", "b", "z"), (15, 30), 4)
    want = [r.row() for _, r in W.ablation(c, R.TreeReader(c, b.tree))]
    monkeypatch.setattr(R, "OBJECT_LIMIT", 119)
    r = R.TreeReader(c, b.tree)
    r.wave, asked, of_leaves = 4, [], R.TreeReader.of_leaves
    monkeypatch.setattr(R.TreeReader, "of_leaves", lambda self, o, leaves: asked.append(leaves) or of_leaves(self, o, leaves))
    assert [x.row() for _, x in W.ablation(c, r)] == want
    first = M.open_leaves(c, r, c.mask0)[:4]
    r.near_objects(first)
    at = len(asked)
    assert sum(len(v[0]) for v in r.near.values()) <= 119 and r.near_objects(first) is not None and len(asked) == at


def test_page_buffer_of_long_reads():
    from collections import OrderedDict

    from absentia.plans.reader import PageBuffer

    rng = np.random.default_rng(3)
    buffer, held, used, reads = PageBuffer(30), OrderedDict(), 0, 0
    for _ in range(300):
        ids = rng.permutation(200)[: int(rng.choice([0, 1, 5, 40, 200]))]
        sizes = ids % 7 + 1 + 40 * (ids == 11)
        buffer.touch(1, ids, sizes)
        for i, size in zip(ids.tolist(), sizes.tolist()):
            if i in held:
                held.move_to_end(i)
                continue
            reads, held[i], used = reads + size, size, used + size
            while used > 30 and len(held) > 1:
                used -= held.popitem(last=False)[1]
        assert buffer.reads == reads and [i for _, i in buffer.held] == list(held)


def test_objects_are_counted_before_all_nodes_are_bounded(spark, monkeypatch):
    from absentia.plans import reader as R

    b = W.Bench(spark, make(spark, 600, 5), 2)
    c = b.question(("a", "b"), (30,), 4)
    monkeypatch.setattr(R, "OBJECT_LIMIT", 0)
    r, waves, tally = R.TreeReader(c, b.tree), [], R.TreeReader.tally
    r.wave = 16
    monkeypatch.setattr(R.TreeReader, "tally", lambda self, masks, leaves: waves.append(int((self.sizes > 0).sum())) or tally(self, masks, leaves))
    assert M.bound_prune(c, r).row() == M.one_scan(c).row()
    assert waves[0] < b.tree.counts[1] / 2
