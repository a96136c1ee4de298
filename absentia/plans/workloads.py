"""The experiment workloads, re-expressed on the given tables, and their measures.

Each ``wX_answers`` returns one answer per parameter value; ``measure`` runs methods over questions and
records the cost measures; ``report`` averages them.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.scoring import blend, similarity
from ..index import tree as index
from ..operators.topk import Corpus, at_position, keyword_counts, topk_scan
from ..sources.tables import CORPORA, corpus
from ..types import MAX_ENUMERATED, Question, QuestionError, Refined, SpatialQuery
from . import methods as M
from .context import Context, bind
from .planner import pruned
from .reader import TreeReader, encoded_leaves

PARTS_WORDS = ("red", "widget", "PROMO", "small")
ORDERS_WORDS = ("red", "widget", "BUILDING", "hot")
MORE_WORDS = ("red", "widget", "BUILDING", "hot", "small", "blue", "steel", "FURNITURE")
MERCHANT_WORDS = ("PROMO", "SMALL", "ASIA")
LINE_WORDS = ("red", "widget", "PROMO", "flag:A")

ANSWER = "param string, keywords string, mask long, rank long, k_prime long, delta_k long, delta_doc int, penalty double"
MEASURE = "workload string, param string, method string, qid long, penalty double, rank long, mask long, time_ms double, ios long, nodes long, enumerated long, ranked long, pruned long, stopped long, exact boolean"


class Bench:
    """A corpus with its tree, kept for a series of questions."""

    def __init__(self, spark: SparkSession, objects: DataFrame, capacity: int = index.CAPACITY, norm: str = "bbox", curve: str = "morton"):
        self.spark = spark
        self.plain = Corpus.of(objects.persist(), norm)
        self.tree = index.build(self.plain.objects, self.plain.space, capacity, curve)
        self.corpus = Corpus(self.tree.objects, self.plain.space)

    def question(self, words: tuple[str, ...], positions: Iterable[int] = (51,), k: int = 10, alpha: float = 0.5, lam: float = 0.5, model: str = "jaccard", ids: tuple[int, ...] | None = None) -> Context:
        """Query at the centre of the box; the missing objects stand at the given positions of its ranking."""
        x, y = self.plain.space.centre
        q = SpatialQuery(x, y, tuple(words), k, alpha)
        ids = tuple(at_position(self.plain, q, list(positions))) if ids is None else ids
        return bind(self.corpus, Question(q, ids, lam, model))


METHODS: dict[str, Callable[[Context, index.Tree | TreeReader], Refined]] = {
    "seq_plain": lambda c, t: M.seq_plain(c, t),
    "seq_pruned": lambda c, t: M.seq_pruned(c, t),
    "bound_prune": lambda c, t: M.bound_prune(c, t),
    "one_scan": lambda c, t: M.one_scan(c),
}


def answers(spark: SparkSession, rows: list[tuple[str, Refined]]) -> DataFrame:
    return spark.createDataFrame([(p, *r.row()) for p, r in rows], ANSWER)


def w1_answers(b: Bench, run=METHODS["bound_prune"]) -> DataFrame:
    return answers(b.spark, [(str(k), run(b.question(ORDERS_WORDS, (5 * k + 1,), k), b.tree)) for k in (3, 10, 30, 100)])


def w2_answers(b: Bench, run=METHODS["bound_prune"], sizes=(2, 4, 6, 8)) -> DataFrame:
    return answers(b.spark, [(str(n), run(b.question(MORE_WORDS[:n]), b.tree)) for n in sizes])


def w3_answers(b: Bench, run=METHODS["bound_prune"]) -> DataFrame:
    return answers(b.spark, [(str(a), run(b.question(ORDERS_WORDS, alpha=a), b.tree)) for a in (0.1, 0.3, 0.5, 0.7, 0.9)])


def w4_answers(b: Bench, run=METHODS["bound_prune"]) -> DataFrame:
    return answers(b.spark, [(str(v), run(b.question(ORDERS_WORDS, lam=v), b.tree)) for v in (0.1, 0.3, 0.5, 0.7, 0.9)])


def w5_answers(b: Bench, run=METHODS["bound_prune"]) -> DataFrame:
    return answers(b.spark, [(str(r), run(b.question(ORDERS_WORDS, (r,)), b.tree)) for r in (31, 51, 101, 151, 201)])


W6_POSITIONS = ((51,), (20, 51), (20, 35, 51), (15, 20, 35, 51))


def w6_answers(b: Bench, run=METHODS["bound_prune"]) -> DataFrame:
    return answers(b.spark, [(str(len(p)), run(b.question(PARTS_WORDS, p), b.tree)) for p in W6_POSITIONS])


THREADED = ("seq_plain", "seq_pruned", "bound_prune")


def w7_answers(b: Bench) -> DataFrame:
    c = b.question(ORDERS_WORDS)
    reader, rows = TreeReader(c, b.tree), []
    for w in (1, 2, 4, 8):
        rows += [(f"{m}/{w}", getattr(M, m)(c, reader, workers=w)) for m in THREADED]
    return answers(b.spark, rows)


def ablation(c: Context, t: index.Tree) -> list[tuple[str, Refined]]:
    rows = []
    for stop in (False, True):
        for order in ("mask", "promising"):
            for cache in (False, True):
                name = "+".join(n for n, on in (("stop", stop), ("order", order != "mask"), ("cache", cache)) if on) or "none"
                rows.append((name, M.seq_pruned(c, t, early_stop=stop, order=order, dominator_cache=cache)))
    return rows


def w8_answers(b: Bench) -> DataFrame:
    c = b.question(ORDERS_WORDS)
    return answers(b.spark, ablation(c, TreeReader(c, b.tree)))


W9_SIZES = (100, 200, 400, 800)


def frequent_words(objects: DataFrame, n: int) -> tuple[str, ...]:
    return tuple(r.keyword for r in keyword_counts(objects).orderBy(F.desc("n"), "keyword").limit(n).collect())


def w9_answers(b: Bench, picks=("promising", "ordered"), base: str = "one_scan") -> DataFrame:
    c = b.question(frequent_words(b.plain.objects, 8))
    return answers(b.spark, [(f"{p}/{t}", M.sampled(c, t, base, b.tree, p)) for p in picks for t in W9_SIZES])


W10_SHARES = (167, 333, 500, 667, 1000)
W10_POSITION = 301


def subset(objects: DataFrame, share: int, keep: int) -> DataFrame:
    """Nested, repeatable subsets by an arithmetic hash of the id; always with one named object.

    The hash is obj_id * 2654435761 % 1000, worked out from remainders, so that the product of a large id can't overflow.
    """
    return objects.where((F.col("obj_id") % 1000 * (2654435761 % 1000) % 1000 < share) | (F.col("obj_id") == keep))


def w10_answers(spark: SparkSession, objects: DataFrame, run=pruned) -> DataFrame:
    full = Corpus.of(objects.persist())
    m = at_position(full, SpatialQuery(*full.space.centre, LINE_WORDS), [W10_POSITION])[0]
    rows = []
    for share in W10_SHARES:
        b = Bench(spark, subset(objects, share, m))
        rows.append((str(share), run(b.question(LINE_WORDS, ids=(m,)), b.tree)))
    return answers(spark, rows)


def w11_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cardinality and vocabulary of every corpus."""
    out = None
    for name in CORPORA:
        o = corpus(name, spark, sf_dir)
        row = o.agg(F.count("*").alias("objects"), F.sum("doc_len").cast("long").alias("postings")).crossJoin(o.select(F.explode("doc").alias("k")).agg(F.count_distinct("k").alias("vocabulary"))).select(F.lit(name).alias("corpus"), "objects", "vocabulary", "postings")
        out = row if out is None else out.unionByName(row)
    return out


def w13_answers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A guest who misses one part in a top-3; a merchant who is not in a top-10."""
    parts = Bench(spark, corpus("parts", spark, sf_dir))
    merchants = Bench(spark, corpus("suppliers", spark, sf_dir))
    n = merchants.plain.space.n
    return answers(spark, [("hotel", M.bound_prune(parts.question(PARTS_WORDS, (16,), 3), parts.tree)), ("merchant", M.bound_prune(merchants.question(MERCHANT_WORDS, (min(31, n),), min(10, max(1, n // 4))), merchants.tree))])


# ---------------------------------------------------------------- measures


def questions(b: Bench, count: int, n_keywords: int = 4, k: int = 10, rank: int = 51, alpha: float = 0.5, lam: float = 0.5, seed: int = 42, missing: int = 1) -> list[Context]:
    """Seeded questions: the place of a hash-chosen object, the commonest keywords around it, the object at a rank missing.

    With several ``missing`` they stand at random ranks from 11 to 51.  Places whose question has no meaning, or
    more keywords in all than can be enumerated, give way to the next ones by hash, until ``count`` are found or all
    places are used.
    """
    near = F.abs(F.xxhash64(F.lit(seed), F.col("obj_id")))
    out: list[Context] = []
    rng = np.random.default_rng(seed)
    for s in b.plain.objects.select("obj_id", "x", "y").orderBy(near, "obj_id").toLocalIterator():
        if len(out) == count:
            break
        words = topk_scan(b.plain, SpatialQuery(s.x, s.y, (), 50, 0.999)).select(F.explode("doc").alias("w")).groupBy("w").count().orderBy(F.desc("count"), "w").limit(n_keywords).collect()
        q = SpatialQuery(s.x, s.y, tuple(r.w for r in words), k, alpha)
        ranks = [rank] if missing == 1 else sorted(int(r) for r in rng.choice(np.arange(11, 52), size=missing, replace=False))
        try:
            c = bind(b.corpus, Question(q, tuple(at_position(b.plain, q, ranks)), lam))
        except QuestionError:
            continue
        if c.n <= MAX_ENUMERATED:
            out.append(c)
    return out


def settings(name: str, b: Bench, count: int = 20, seed: int = 42) -> dict[str, list[Context]]:
    """The questions of a workload by parameter value."""
    ask = lambda **kw: questions(b, count, seed=seed, **kw)
    plans: dict[str, Callable[[], dict[str, list[Context]]]] = {
        "w1": lambda: {str(k): ask(k=k, rank=5 * k + 1) for k in (3, 10, 30, 100)},
        "w2": lambda: {str(n): ask(n_keywords=n) for n in (2, 4, 6, 8)},
        "w3": lambda: {str(a): ask(alpha=a) for a in (0.1, 0.3, 0.5, 0.7, 0.9)},
        "w4": lambda: {str(v): ask(lam=v) for v in (0.1, 0.3, 0.5, 0.7, 0.9)},
        "w5": lambda: {str(r): ask(rank=r) for r in (31, 51, 101, 151, 201)},
        "w6": lambda: {str(m): ask(missing=m) for m in (1, 2, 3, 4)},
        "w7": lambda: {"4": ask()},
        "w8": lambda: {"4": ask()},
        "w9": lambda: {"8": ask(n_keywords=8)},
    }
    return plans[name]()


def variants(name: str) -> dict[str, Callable[[Context, index.Tree], Refined]]:
    """The methods a workload compares."""
    if name == "w7":
        return {f"{m}/{w}": (lambda c, t, m=m, w=w: getattr(M, m)(c, t, workers=w)) for w in (1, 2, 4, 8) for m in THREADED}
    if name == "w8":
        flags = [(s, o, k) for s in (False, True) for o in ("mask", "promising") for k in (False, True)]
        label = lambda s, o, k: "+".join(n for n, on in (("stop", s), ("order", o != "mask"), ("cache", k)) if on) or "none"
        return {label(*f): (lambda c, t, f=f: M.seq_pruned(c, t, early_stop=f[0], order=f[1], dominator_cache=f[2])) for f in flags}
    if name == "w9":
        exact = {"bound_prune": METHODS["bound_prune"], "seq_pruned": METHODS["seq_pruned"], "one_scan": METHODS["one_scan"]}
        bases = ("seq_plain", "seq_pruned", "bound_prune")
        return exact | {f"{p}/{m}/{n}": (lambda c, t, p=p, m=m, n=n: M.sampled(c, n, m, t, p)) for p in ("promising", "ordered") for m in bases for n in W9_SIZES}
    return METHODS


def run_workload(name: str, b: Bench, count: int = 20, seed: int = 42) -> DataFrame:
    """Measures of a workload: a row per setting, question and method."""
    return measure(b, name, settings(name, b, count, seed), variants(name))


def scale_measures(spark: SparkSession, objects: DataFrame) -> DataFrame:
    """Cost measures of the methods on growing subsets."""
    full = Corpus.of(objects.persist())
    m = at_position(full, SpatialQuery(*full.space.centre, LINE_WORDS), [W10_POSITION])[0]
    out = None
    for share in W10_SHARES:
        b = Bench(spark, subset(objects, share, m))
        rows = measure(b, "w10", {str(share): [b.question(LINE_WORDS, ids=(m,))]})
        out = rows if out is None else out.unionByName(rows)
    return out


def bounds_and_truth(b: Bench, c: Context) -> DataFrame:
    """(level, node_id, upper, hi, lo, best, truth): bounds of every node under the original keywords, the best score in it and its dominators.

    Bounds are worked out on the executors in Arrow batches of nodes; the truth is an aggregation of the objects by
    leaf, merged level by level.
    """
    from ..functions import bounds
    from .distributed import node_view, nodes_of

    q, space, members, mask0 = c.question.query, c.corpus.space, c.members, np.array([c.mask0])
    own = int(c.m_bits[0]), int(c.m_len[0]), float(c.m_dist[0])
    bar, model = float(c.st_missing(mask0)[0][0]), c.question.model

    def run(batches):
        for batch in batches:
            if batch.num_rows:
                nodes = nodes_of(batch, members)
                near, far = bounds.box_distances(nodes.box, q.x, q.y, space)
                hi, lo = bounds.box_kernel(nodes, near, far, mask0, *own, q.alpha, model)
                upper = bounds.st_upper(nodes, near, mask0, q.alpha, model)
                yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int32()), pa.array(nodes.ids), pa.array(upper[:, 0]), pa.array(hi[:, 0]), pa.array(lo[:, 0])], ["level", "node_id", "upper", "hi", "lo"])

    bounded = node_view(c, b.tree).mapInArrow(run, "level int, node_id long, upper double, hi long, lo long")
    size = int(mask0[0]).bit_count()
    st = blend(F.col("d"), similarity(F.bit_count(F.col("b").bitwiseAND(F.lit(int(mask0[0])).cast("long"))), F.col("doc_len"), F.lit(size), model), q.alpha)
    objects = encoded_leaves(c, b.tree).select("leaf_id", st.alias("st"))
    leaves = objects.groupBy("leaf_id").agg(F.max("st").alias("best"), F.count_if(F.col("st") > F.lit(bar)).alias("truth"))
    levels = F.sequence(F.lit(1), F.lit(b.tree.height))
    width = F.pow(F.lit(float(b.tree.capacity)), F.col("level") - 1).cast("long")
    truth = leaves.withColumn("level", F.explode(levels)).groupBy("level", F.floor(F.col("leaf_id") / width).cast("long").alias("node_id")).agg(F.max("best").alias("best"), F.sum("truth").alias("truth"))
    return bounded.join(truth, ["level", "node_id"])


def bound_slack(b: Bench, c: Context) -> DataFrame:
    """Tightness of the dominator bounds by level: mean of (most - truth) and (truth - fewest) under the original keywords."""
    above, below = F.col("hi") - F.col("truth"), F.col("truth") - F.col("lo")
    return bounds_and_truth(b, c).groupBy("level").agg(F.count("*").alias("nodes"), F.avg(above).alias("above"), F.avg(below).alias("below"), F.min(above).alias("least_above"), F.min(below).alias("least_below"))


def measured(workload: str, param: str, method: str, qid: int, run: Callable[[], Refined]) -> tuple:
    began = time.perf_counter()
    r = run()
    ms = (time.perf_counter() - began) * 1000.0
    s = r.stats
    return (workload, param, method, qid, r.penalty, r.rank, r.mask, ms, *(int(s.get(k, 0)) for k in ("ios", "nodes", "enumerated", "ranked", "pruned", "stopped")), r.exact)


def measure(b: Bench, workload: str, settings: dict[str, list[Context]], methods: dict | None = None) -> DataFrame:
    """One row per setting, question and method.  The question's view of the tree is read once, outside the times."""
    rows = []
    for param, contexts in settings.items():
        for qid, c in enumerate(contexts):
            reader = TreeReader(c, b.tree)
            for name, run in (methods or METHODS).items():
                rows.append(measured(workload, param, name, qid, lambda: run(c, reader)))
    return b.spark.createDataFrame(rows, MEASURE)


def report(measures: DataFrame) -> DataFrame:
    """Averages by workload, setting and method, with subtotals."""
    return measures.groupingSets([["workload", "param", "method"], ["workload", "method"]], "workload", "param", "method").agg(
        *[F.round(F.avg(c), 4).alias(c) for c in ("penalty", "time_ms", "ios", "nodes", "enumerated", "ranked", "pruned", "stopped")], F.percentile_approx("time_ms", 0.95).alias("p95_ms"), F.count("*").alias("questions")
    )


def losses(measures: DataFrame, exact: str, sampled: list[str]) -> DataFrame:
    """Penalty loss and time saved of sampled methods against the exact one."""
    e = measures.where(F.col("method") == exact).select("workload", "qid", F.col("penalty").alias("best"), F.col("time_ms").alias("full_ms"))
    s = measures.where(F.col("method").isin(sampled)).join(e, ["workload", "qid"])
    return s.groupBy("workload", "param", "method").agg(F.avg(F.when(F.col("best") > 0, (F.col("penalty") - F.col("best")) / F.col("best")).otherwise(0.0)).alias("penalty_loss"), F.avg(1.0 - F.col("time_ms") / F.col("full_ms")).alias("time_saved"))
