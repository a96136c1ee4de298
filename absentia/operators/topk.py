"""Ranked retrieval over DataFrames."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import scoring
from ..functions.scoring import Space
from ..types import QuestionError, SpatialQuery


@dataclass
class Corpus:
    """Objects with the space they live in."""

    objects: DataFrame
    space: Space

    @classmethod
    def of(cls, objects: DataFrame, norm: str | float = "bbox") -> Corpus:
        return cls(objects, scoring.space_of(objects, norm))


def scored(corpus: Corpus, q: SpatialQuery, model: str = "jaccard") -> DataFrame:
    """Objects with sdist, tsim and st."""
    df = corpus.objects.withColumn("sdist", scoring.sdist(F.col("x"), F.col("y"), q.x, q.y, corpus.space))
    df = df.withColumn("tsim", scoring.tsim(F.col("doc"), list(q.keywords), model))
    return df.withColumn("st", scoring.blend(F.col("sdist"), F.col("tsim"), q.alpha))


def topk_scan(corpus: Corpus, q: SpatialQuery, model: str = "jaccard", offset: int = 0) -> DataFrame:
    """The k best objects, ties by id: partial top-k in every task, no total sort."""
    return scored(corpus, q, model).select("obj_id", "x", "y", "doc", "sdist", "tsim", "st").orderBy(F.desc("st"), "obj_id").offset(offset).limit(q.k)


def at_position(corpus: Corpus, q: SpatialQuery, positions: list[int], model: str = "jaccard") -> list[int]:
    """Ids at 1-based positions of the order by score, then id (top of the largest position only)."""
    top = scored(corpus, q, model).select("obj_id", "st").orderBy(F.desc("st"), "obj_id").limit(max(positions)).collect()
    top.sort(key=lambda r: (-r.st, r.obj_id))
    if len(top) < max(positions):
        raise QuestionError(f"there are only {len(top)} objects")
    return [top[p - 1].obj_id for p in positions]


def rank_of(corpus: Corpus, q: SpatialQuery, ids: list[int], model: str = "jaccard") -> DataFrame:
    """(obj_id, st, rank) of the named objects: one scan with a counter per object, no sort."""
    s = scored(corpus, q, model).select("obj_id", "st")
    named = s.where(F.col("obj_id").isin(ids)).withColumnRenamed("obj_id", "m").withColumnRenamed("st", "m_st")
    rows = s.join(F.broadcast(named), s.st > named.m_st).groupBy("m").count()
    return named.join(rows, "m", "left").select(F.col("m").alias("obj_id"), F.col("m_st").alias("st"), (F.coalesce("count", F.lit(0)) + 1).alias("rank"))


def rank_of_set(corpus: Corpus, q: SpatialQuery, ids: list[int], model: str = "jaccard") -> DataFrame:
    """The worst rank among the named objects."""
    return rank_of(corpus, q, ids, model).agg(F.max("rank").alias("rank"))


def rank_all(corpus: Corpus, q: SpatialQuery, model: str = "jaccard") -> DataFrame:
    """(obj_id, st, rank) of every object without one global window.

    Scores are counted (partial aggregation), the counts of distinct scores are range-partitioned by score and
    summed inside each partition; the partitions' totals, one row each, give the offsets.
    """
    s = scored(corpus, q, model).select("obj_id", "st")
    counts = s.groupBy("st").agg(F.count("*").alias("n"))
    parts = counts.repartitionByRange(F.desc("st")).withColumn("p", F.spark_partition_id())
    from pyspark.sql.window import Window

    inner = Window.partitionBy("p").orderBy(F.desc("st")).rowsBetween(Window.unboundedPreceding, -1)
    local = parts.withColumn("before", F.coalesce(F.sum("n").over(inner), F.lit(0)))
    totals = parts.groupBy("p").agg(F.sum("n").alias("t"))
    offsets = totals.alias("a").join(totals.alias("b"), F.col("b.p") < F.col("a.p"), "left").groupBy(F.col("a.p").alias("p")).agg(F.coalesce(F.sum("b.t"), F.lit(0)).alias("o"))
    ranks = local.join(F.broadcast(offsets), "p").select("st", (F.col("before") + F.col("o") + 1).alias("rank"))
    return s.join(ranks, "st").select("obj_id", "st", "rank")


def dominators(corpus: Corpus, q: SpatialQuery, obj_id: int, model: str = "jaccard") -> DataFrame:
    """Objects that score strictly higher than the named one."""
    s = scored(corpus, q, model)
    m = s.where(F.col("obj_id") == obj_id).select(F.col("st").alias("m_st"))
    return s.join(F.broadcast(m), s.st > m.m_st).select("obj_id", "sdist", "tsim", "st")


def explain_missing(corpus: Corpus, q: SpatialQuery, ids: list[int], model: str = "jaccard") -> DataFrame:
    """Why each named object is missing: rank, parts of its score, gap to the k-th score, and its dominators by kind."""
    s = scored(corpus, q, model).select("obj_id", "sdist", "tsim", "st")
    kth = s.orderBy(F.desc("st"), "obj_id").limit(q.k).agg(F.min("st").alias("kth"))
    m = s.where(F.col("obj_id").isin(ids)).select(F.col("obj_id").alias("m"), F.col("sdist").alias("md"), F.col("tsim").alias("mt"), F.col("st").alias("ms"))
    near, like = F.col("sdist") < F.col("md"), F.col("tsim") > F.col("mt")
    agg = s.join(F.broadcast(m), s.st > m.ms).groupBy("m").agg(
        F.count("*").alias("n"), F.count_if(near & ~like).alias("by_distance"), F.count_if(~near & like).alias("by_text"), F.count_if(near & like).alias("by_both")
    )
    out = m.join(agg, "m", "left").crossJoin(F.broadcast(kth))
    zero = lambda c: F.coalesce(F.col(c), F.lit(0))
    return out.select(
        F.col("m").alias("obj_id"), (zero("n") + 1).alias("rank"), F.round("md", 6).alias("sdist"), F.round("mt", 6).alias("tsim"), F.round("ms", 6).alias("st"), F.round(F.col("kth") - F.col("ms"), 6).alias("gap"), zero("by_distance").alias("by_distance"), zero("by_text").alias("by_text"), zero("by_both").alias("by_both")
    )


def result_delta(corpus: Corpus, before: SpatialQuery, after: SpatialQuery, model: str = "jaccard") -> DataFrame:
    """Objects of either result with whether they were kept, gained or lost."""
    a, b = topk_scan(corpus, before, model).select("obj_id", F.lit(1).alias("a")), topk_scan(corpus, after, model).select("obj_id", F.lit(1).alias("b"))
    change = F.when(F.col("a").isNull(), "gained").when(F.col("b").isNull(), "lost").otherwise("kept")
    return a.join(b, "obj_id", "full_outer").select("obj_id", change.alias("change"))


def keyword_counts(objects: DataFrame) -> DataFrame:
    """(keyword, n): in how many objects each keyword occurs."""
    return objects.select(F.explode("doc").alias("keyword")).groupBy("keyword").agg(F.count("*").alias("n"))
