"""Filters, joins, aggregations, windows and set operators that a user of the methods needs around them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import scoring
from ..functions.scoring import Space
from ..types import SpatialQuery

# ---------------------------------------------------------------- filters


def where_keywords(df: DataFrame, words, mode: str = "any") -> DataFrame:
    """Objects that hold any, all or none of the words."""
    asked = F.array(*[F.lit(w) for w in words])
    if mode == "any":
        return df.where(F.arrays_overlap("doc", asked))
    if mode == "all":
        return df.where(F.forall(asked, lambda w: F.array_contains("doc", w)))
    return df.where(~F.arrays_overlap("doc", asked))


def in_box(df: DataFrame, x0: float, x1: float, y0: float, y1: float) -> DataFrame:
    """Closed ranges on both axes, so Parquet statistics can skip row groups."""
    return df.where(F.col("x").between(x0, x1) & F.col("y").between(y0, y1))


def in_radius(df: DataFrame, q: SpatialQuery, radius: float, space: Space) -> DataFrame:
    """Objects within a normalised distance: the box first (pushed down), then the circle."""
    w, h, d = space.scale
    boxed = in_box(df, q.x - radius * d * w, q.x + radius * d * w, q.y - radius * d * h, q.y + radius * d * h)
    return boxed.where(scoring.sdist(F.col("x"), F.col("y"), q.x, q.y, space) <= radius)


def dominating_radius(m_dist: float, m_tsim: float, alpha: float, best_tsim: float = 1.0) -> float:
    """Farthest distance at which an object can still beat the missing one."""
    return m_dist + (1.0 - alpha) / alpha * (best_tsim - m_tsim)


# ---------------------------------------------------------------- joins


def within(a: DataFrame, b: DataFrame, radius: float) -> DataFrame:
    """Pairs (a_id, b_id) closer than radius in raw coordinates: equi-join on grid cells of that width.

    Each left row meets its own and the eight neighbouring cells, so no pair is lost and none comes twice.
    """
    cell = lambda c: F.floor(F.col(c) / F.lit(radius)).cast("long")
    near = F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i in (-1, 0, 1) for j in (-1, 0, 1)])
    left = a.select(F.col("obj_id").alias("a_id"), F.col("x").alias("ax"), F.col("y").alias("ay"), F.explode(near).alias("o")).select("a_id", "ax", "ay", (F.floor(F.col("ax") / radius).cast("long") + F.col("o.i")).alias("cx"), (F.floor(F.col("ay") / radius).cast("long") + F.col("o.j")).alias("cy"))
    right = b.select(F.col("obj_id").alias("b_id"), F.col("x").alias("bx"), F.col("y").alias("by"), cell("x").alias("cx"), cell("y").alias("cy"))
    dx, dy = F.col("ax") - F.col("bx"), F.col("ay") - F.col("by")
    return left.join(right, ["cx", "cy"]).where(dx * dx + dy * dy <= F.lit(radius * radius)).select("a_id", "b_id")


def asof(left: DataFrame, right: DataFrame, by: list[str], time: str, value: str) -> DataFrame:
    """Each left row with the last ``value`` of the right side at or before its time: a union and one window per key."""
    l = left.select(*by, F.col(time).alias("_t"), F.lit(1).alias("_side"), F.lit(None).cast(right.schema[value].dataType).alias("_v"), F.struct(*left.columns).alias("_row"))  # noqa: E741
    r = right.select(*by, F.col(time).alias("_t"), F.lit(0).alias("_side"), F.col(value).alias("_v"), F.lit(None).cast(l.schema["_row"].dataType).alias("_row"))
    w = Window.partitionBy(*by).orderBy("_t", "_side").rowsBetween(Window.unboundedPreceding, 0)
    return l.unionByName(r).withColumn("_last", F.last("_v", ignorenulls=True).over(w)).where("_side = 1").select("_row.*", F.col("_last").alias(f"last_{value}"))


def interval_join(a: DataFrame, b: DataFrame, by: str, a_time: str, b_time: str, seconds: int) -> DataFrame:
    """Pairs whose times differ by at most ``seconds``: equi-join on the key and on buckets of that length."""
    at = lambda c: F.unix_timestamp(F.col(c))
    left = a.withColumn("_b", F.explode(F.array(*[F.floor(at(a_time) / seconds) + i for i in (-1, 0, 1)])))
    right = b.withColumn("_b", F.floor(at(b_time) / seconds))
    return left.join(right, [by, "_b"]).where(F.abs(at(a_time) - at(b_time)) <= seconds).drop("_b")


def keyword_match(objects: DataFrame, words) -> DataFrame:
    """(obj_id, hits): postings restricted to the asked words, counted per object."""
    return objects.select("obj_id", F.explode("doc").alias("w")).where(F.col("w").isin(list(words))).groupBy("obj_id").agg(F.count("*").alias("hits"))


def tie_pairs(scores: DataFrame, digits: int = 9) -> DataFrame:
    """(st, n, first_id): groups of objects with equal rounded scores, without pairing them up."""
    return scores.groupBy(F.round("st", digits).alias("st")).agg(F.count("*").alias("n"), F.min("obj_id").alias("first_id")).where("n > 1")


def nested_sample(df: DataFrame, share: int, out_of: int = 1000, seed: int = 0) -> DataFrame:
    """Repeatable samples that contain each other as the share grows."""
    return df.where(F.pmod(F.xxhash64(F.lit(seed), "obj_id"), F.lit(out_of)) < share)


# ---------------------------------------------------------------- aggregations


def keyword_report(objects: DataFrame, place: Column) -> DataFrame:
    """Keyword counts by place and over all (rollup)."""
    return objects.select(place.alias("place"), F.explode("doc").alias("keyword")).rollup("place", "keyword").agg(F.count("*").alias("n"), F.grouping_id().alias("level"))


def vocabulary(objects: DataFrame) -> DataFrame:
    """Exact and approximate number of distinct keywords."""
    return objects.select(F.explode("doc").alias("k")).agg(F.count_distinct("k").alias("exact"), F.approx_count_distinct("k", 0.01).alias("approx"))


def node_masks(objects: DataFrame, bits: Column, group: Column) -> DataFrame:
    """Union and intersection of keyword sets of a group, as bit aggregates over the universe."""
    return objects.select(group.alias("g"), bits.alias("b")).groupBy("g").agg(F.bit_or("b").alias("union_mask"), F.bit_and("b").alias("inter_mask"))


def best_per_question(rows: DataFrame, top: int = 1) -> DataFrame:
    """The best answers of each question by (penalty, delta_doc, mask)."""
    w = Window.partitionBy("qid").orderBy("penalty", "delta_doc", "mask")
    return rows.withColumn("place", F.row_number().over(w)).where(F.col("place") <= top)
