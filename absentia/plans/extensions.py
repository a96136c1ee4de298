"""Extensions beyond keyword edits: other weights, other places, and both, on grids.

The keywords stay; each grid point is a counter in one scan of the objects.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.scoring import blend, sdist, tsim
from ..operators.topk import Corpus
from ..types import Question


def _grid(corpus: Corpus, question: Question, points: list[tuple[float, float, float]]) -> DataFrame:
    """(x, y, alpha, rank) with the worst rank of the missing objects at each grid point."""
    q = question.query
    spark = corpus.objects.sparkSession
    text = tsim(F.col("doc"), list(q.keywords), question.model)
    columns = [blend(sdist(F.col("x"), F.col("y"), x, y, corpus.space), F.col("t"), a).alias(f"s{i}") for i, (x, y, a) in enumerate(points)]
    scored = corpus.objects.withColumn("t", text).select("obj_id", *columns)
    rows = scored.where(F.col("obj_id").isin(list(question.missing_ids))).collect()
    bars = {i: min(r[f"s{i}"] for r in rows) for i in range(len(points))}
    counts = scored.agg(*[F.count_if(F.col(f"s{i}") > F.lit(bars[i])).alias(f"c{i}") for i in range(len(points))]).first()
    return spark.createDataFrame([(x, y, a, int(counts[f"c{i}"]) + 1) for i, (x, y, a) in enumerate(points)], "x double, y double, alpha double, rank long")


def refine_alpha(corpus: Corpus, question: Question, steps: int = 9) -> DataFrame:
    """Ranks over a grid of weights, nearest to the asked weight first."""
    q = question.query
    grid = [(q.x, q.y, (i + 1) / (steps + 1)) for i in range(steps)]
    return _grid(corpus, question, grid).withColumn("moved", F.round(F.abs(F.col("alpha") - F.lit(q.alpha)), 9)).orderBy("moved", "alpha")


def _towards(corpus: Corpus, question: Question, steps: int) -> list[tuple[float, float, float]]:
    rows = corpus.objects.where(F.col("obj_id").isin(list(question.missing_ids))).agg(F.avg("x"), F.avg("y")).first()
    q = question.query
    return [(q.x + (rows[0] - q.x) * i / steps, q.y + (rows[1] - q.y) * i / steps, i / steps) for i in range(steps + 1)]


def refine_location(corpus: Corpus, question: Question, steps: int = 8) -> DataFrame:
    """Ranks for query points on the way to the middle of the missing objects."""
    way = _towards(corpus, question, steps)
    return _grid(corpus, question, [(x, y, question.query.alpha) for x, y, _ in way]).orderBy("rank", "x", "y")


def refine_both(corpus: Corpus, question: Question, steps: int = 4) -> DataFrame:
    """Ranks over points on the way and weights."""
    way = _towards(corpus, question, steps)
    return _grid(corpus, question, [(x, y, (i + 1) / (steps + 1)) for x, y, _ in way for i in range(steps)]).orderBy("rank", "x", "y", "alpha")
