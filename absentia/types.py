"""Questions, answers and the row types they travel in."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import types as T

#: One object: a point and a set of keywords.
OBJECTS = T.StructType(
    [
        T.StructField("obj_id", T.LongType()),
        T.StructField("x", T.DoubleType()),
        T.StructField("y", T.DoubleType()),
        T.StructField("doc", T.ArrayType(T.StringType())),
        T.StructField("doc_len", T.IntegerType()),
    ]
)

#: One answer.
REFINED = T.StructType(
    [
        T.StructField("keywords", T.StringType()),
        T.StructField("mask", T.LongType()),
        T.StructField("rank", T.LongType()),
        T.StructField("k_prime", T.LongType()),
        T.StructField("delta_k", T.LongType()),
        T.StructField("delta_doc", T.IntegerType()),
        T.StructField("penalty", T.DoubleType()),
    ]
)

MODELS = ("jaccard", "dice", "cosine")
MAX_ENUMERATED = 20


class QuestionError(ValueError):
    """The question has no meaning: bad parameters, an unknown object, or nothing is missing."""


@dataclass(frozen=True)
class SpatialQuery:
    """A top-k query: point, keywords in order, k, and the weight of proximity."""

    x: float
    y: float
    keywords: tuple[str, ...]
    k: int = 10
    alpha: float = 0.5

    def validate(self) -> SpatialQuery:
        if not 0.0 < self.alpha < 1.0:
            raise QuestionError("alpha must lie strictly between 0 and 1")
        if self.k < 1:
            raise QuestionError("k must be at least 1")
        if len(set(self.keywords)) != len(self.keywords):
            raise QuestionError("a keyword is given twice")
        return self


@dataclass(frozen=True)
class Question:
    """A query, the objects its user expected, and the weight of enlarging k against editing keywords."""

    query: SpatialQuery
    missing_ids: tuple[int, ...]
    lam: float = 0.5
    model: str = "jaccard"

    def validate(self) -> Question:
        self.query.validate()
        if not 0.0 <= self.lam <= 1.0:
            raise QuestionError("lambda must lie between 0 and 1")
        if not self.missing_ids or len(set(self.missing_ids)) != len(self.missing_ids):
            raise QuestionError("name at least one missing object, each once")
        if self.model not in MODELS:
            raise QuestionError(f"model must be one of {MODELS}")
        return self


@dataclass
class Refined:
    """An edited keyword set with its rank, the k it needs, its cost, and counters of the work done."""

    mask: int
    keywords: tuple[str, ...]
    rank: int
    k_prime: int
    delta_k: int
    delta_doc: int
    penalty: float
    exact: bool = True
    method: str = ""
    stats: dict[str, float] = field(default_factory=dict)

    def row(self) -> tuple:
        return (",".join(self.keywords), self.mask, self.rank, self.k_prime, self.delta_k, self.delta_doc, self.penalty)
