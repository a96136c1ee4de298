"""The SQL surface: views, table functions and scalar twins."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .functions import candidates as cand
from .functions.penalty import penalty
from .functions.scoring import ROOT2, similarity, similarity_np
from .plans.context import Context, ranks_one_scan
from .sources.tables import CORPORA, corpus

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def views(spark: SparkSession, sf_dir: str, corpora: tuple[str, ...] = ("parts", "orders")) -> None:
    """The given tables and some corpora (objects_<name>) as temporary views."""
    for name in TABLES:
        spark.read.parquet(f"{sf_dir}/{name}.parquet").createOrReplaceTempView(name)
    for name in corpora:
        corpus(name, spark, sf_dir).createOrReplaceTempView(f"objects_{name}")
    assert set(corpora) <= set(CORPORA)


def topk_sql(spark: SparkSession, view: str, x: float, y: float, words: list[str], k: int, alpha: float, scale: tuple[float, float, float]) -> DataFrame:
    """A parameterised top-k statement over a view of objects."""
    text = f"""WITH p AS (SELECT obj_id, doc, doc_len, sqrt(((x - :qx) / :w) * ((x - :qx) / :w) + ((y - :qy) / :h) * ((y - :qy) / :h)) / :d AS dist, size(array_intersect(doc, split(:words, ','))) AS i FROM {view})
SELECT obj_id, :alpha * (1 - dist) + (1 - :alpha) * if(doc_len + :n - i > 0, i / (doc_len + :n - i), 0D) AS st FROM p ORDER BY st DESC, obj_id LIMIT :k"""
    return spark.sql(text, args={"qx": x, "qy": y, "w": scale[0], "h": scale[1], "d": scale[2], "words": ",".join(words), "alpha": alpha, "n": len(words), "k": k})


@F.udtf(returnType=T.StructType([T.StructField("mask", T.LongType()), T.StructField("delta_doc", T.IntegerType()), T.StructField("keywords", T.StringType())]))
class CandidatesUDTF:
    """candidates(asked, missing_doc, distance): the keyword sets at an edit distance (-1: all)."""

    def eval(self, asked: list, doc: list, distance: int) -> Iterator[tuple]:
        members, mask0 = cand.universe(tuple(asked), [list(doc)])
        for d in range(len(members) + 1) if distance < 0 else [distance]:
            for m in cand.at_distance(len(members), mask0, d).tolist():
                yield int(m), d, ",".join(cand.words_of(m, members))


def why_not_udtf(ctx: Context):
    """A table function why_not(k, lambda) over the ranks of one prepared question."""
    masks = ctx.all_masks()
    ranks = ranks_one_scan([ctx], [masks])[0].max(1)
    members, mask0, r0, weights = ctx.members, ctx.mask0, ctx.r0, ctx.weights

    @F.udtf(returnType="place int, keywords string, rank long, k_prime long, penalty double")
    class WhyNot:
        def eval(self, k: int, lam: float) -> Iterator[tuple]:
            d = np.bitwise_count(masks ^ mask0)
            cost = np.array([penalty(int(r), int(e), k, r0, len(members), lam) for r, e in zip(ranks, d)])
            order = np.lexsort((masks, -cand.total_particularity(masks, mask0, weights), d, cost))
            for i, row in enumerate(order.tolist()):
                yield i + 1, ",".join(cand.words_of(int(masks[row]), members)), int(ranks[row]), max(int(ranks[row]), k), float(cost[row])

    return WhyNot


@F.pandas_udf(T.DoubleType())
def tsim_udf(inter: pd.Series, own: pd.Series, asked: pd.Series) -> pd.Series:
    """Jaccard similarity from sizes, for users' own statements."""
    return pd.Series(similarity_np(inter, own, asked))


@F.pandas_udf(T.DoubleType())
def st_udf(distance: pd.Series, text: pd.Series, alpha: pd.Series) -> pd.Series:
    """Blended score from its parts."""
    a = alpha.to_numpy(float)
    return pd.Series(a * (1.0 - distance.to_numpy(float)) + (1.0 - a) * text.to_numpy(float))


@F.pandas_udf(T.MapType(T.StringType(), T.IntegerType()))
def kw_count_map(words: pd.Series) -> dict:
    """Count map of a group's keyword arrays; for small data (the tree keeps counts in long form)."""
    out: dict[str, int] = {}
    for doc in words:
        for w in doc:
            out[w] = out.get(w, 0) + 1
    return out


def register(spark: SparkSession) -> None:
    """Make the functions known to SQL."""
    spark.udtf.register("candidates", CandidatesUDTF)
    spark.udf.register("tsim", tsim_udf)
    spark.udf.register("st_score", st_udf)


def per_question(objects: DataFrame, questions: DataFrame, k: int = 10) -> DataFrame:
    """Top-k of each question: scored in generated code, and each task keeps k rows a question before the shuffle."""
    q = questions.select("qid", F.col("x").alias("qx"), F.col("y").alias("qy"), "keywords", "alpha")
    text = similarity(F.size(F.array_intersect("doc", "keywords")), F.col("doc_len"), F.size("keywords"))
    dx, dy = F.col("x") - F.col("qx"), F.col("y") - F.col("qy")
    st = F.col("alpha") * (F.lit(1.0) - F.sqrt(dx * dx + dy * dy) / F.lit(ROOT2)) + (F.lit(1.0) - F.col("alpha")) * text
    place = F.row_number().over(Window.partitionBy("qid").orderBy(F.desc("st"), "obj_id"))
    return objects.crossJoin(F.broadcast(q)).select("qid", "obj_id", st.alias("st")).withColumn("place", place).where(F.col("place") <= k).select("qid", "obj_id", "st")
