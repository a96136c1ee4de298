"""Candidate keyword sets as bit masks over a small ordered universe, their edit distance and particularity."""

from __future__ import annotations

import heapq
import math
from itertools import combinations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..types import MAX_ENUMERATED, QuestionError


def universe(asked: tuple[str, ...], missing_docs: list[list[str]]) -> tuple[tuple[str, ...], int]:
    """The asked keywords in order, then the missing objects' others sorted; and the mask of the asked ones."""
    extra = sorted({k for doc in missing_docs for k in doc} - set(asked))
    return (*asked, *extra), (1 << len(asked)) - 1


def mask_of(words, members: tuple[str, ...]) -> int:
    own = set(words)
    return sum(1 << i for i, k in enumerate(members) if k in own)


def words_of(mask: int, members: tuple[str, ...]) -> tuple[str, ...]:
    """Keywords of a mask, sorted."""
    return tuple(sorted(k for i, k in enumerate(members) if mask >> i & 1))


def bits(doc: Column, members: tuple[str, ...]) -> Column:
    """Which members a keyword array holds; unrolled, so it stays inside generated code."""
    out = F.lit(0).cast("long")
    for i, k in enumerate(members):
        out = out + F.when(F.array_contains(doc, k), F.lit(1 << i)).otherwise(F.lit(0)).cast("long")
    return out


def enumerate_all(spark: SparkSession, n: int, allow_empty: bool = True) -> DataFrame:
    """All 2**n masks as rows, made by the executors."""
    if n > MAX_ENUMERATED:
        raise QuestionError(f"2**{n} candidates are too many to enumerate; use a sample")
    return spark.range(0 if allow_empty else 1, 1 << n).withColumnRenamed("id", "mask")


def edit_distance(mask: Column, mask0: int) -> Column:
    return F.bit_count(mask.bitwiseXOR(F.lit(mask0).cast("long")))


def at_distance(n: int, mask0: int, d: int) -> np.ndarray:
    """Masks whose symmetric difference to mask0 has d members."""
    return np.array([mask0 ^ sum(1 << i for i in c) for c in combinations(range(n), d)], np.int64)


def particularity(n_t: int, total: int, in_doc: bool) -> float:
    """How much keyword t sets an object apart: positive if it holds the keyword, else negative."""
    weight = math.log((total - n_t + 0.5) / (n_t + 0.5))
    return weight if in_doc else -weight


def particularity_set(members: tuple[str, ...], counts: dict[str, int], total: int, docs: list[list[str]]) -> np.ndarray:
    """Each member's particularity summed over the missing objects."""
    return np.array([sum(particularity(counts.get(k, 0), total, k in doc) for doc in map(set, docs)) for k in members])


def total_particularity(masks: np.ndarray, mask0: int, weights: np.ndarray) -> np.ndarray:
    """Particularity of what a candidate inserts less that of what it deletes, rounded to 9 digits."""
    masks = np.asarray(masks, np.int64)
    out = np.zeros(len(masks))
    for i, w in enumerate(weights):
        had = mask0 >> i & 1
        has = masks >> i & 1
        out += np.where(has > had, w, np.where(has < had, -w, 0.0))
    return np.round(out, 9)


def total_particularity_column(mask: Column, mask0: int, weights: np.ndarray) -> Column:
    out = F.lit(0.0)
    for i, w in enumerate(weights):
        has = F.getbit(mask, F.lit(i)) == 1
        out = out + (F.when(has, 0.0).otherwise(-float(w)) if mask0 >> i & 1 else F.when(has, float(w)).otherwise(0.0))
    return F.round(out, 9)


def ordered(masks: np.ndarray, mask0: int, weights: np.ndarray, order: str = "promising") -> np.ndarray:
    """Enumeration order.  promising: distance, then particularity descending; ascending: ... ascending; mask: as numbered."""
    masks = np.asarray(masks, np.int64)
    if order == "mask":
        return np.sort(masks)
    p = total_particularity(masks, mask0, weights)
    d = np.bitwise_count(masks ^ mask0)
    return masks[np.lexsort((masks, -p if order == "promising" else p, d))]


def best_t(n: int, mask0: int, weights: np.ndarray, count: int) -> np.ndarray:
    """The ``count`` masks of highest total particularity (then distance, then mask), without enumerating 2**n.

    Toggling member i adds a fixed gain, so the best set toggles every positive gain and the others follow by
    giving up the smallest absolute gains: subsets of the sorted absolute gains by ascending sum, from a heap.
    """
    gain = np.array([-w if mask0 >> i & 1 else w for i, w in enumerate(weights)])
    start = mask0
    for i in range(n):
        if gain[i] > 0:
            start ^= 1 << i
    order = np.argsort(np.abs(gain), kind="stable")
    loss = np.abs(gain)[order]
    found, heap, cut = [(0.0, start)], [], None
    if n:
        heap.append((loss[0], 0, start ^ (1 << int(order[0]))))
    while heap and (cut is None or heap[0][0] <= cut + 1e-9):
        total, k, mask = heapq.heappop(heap)
        found.append((total, mask))
        if len(found) == count:
            cut = total  # equal totals still compete by distance and mask
        if len(found) > count + (1 << MAX_ENUMERATED):
            break
        if k + 1 < n:
            bit = 1 << int(order[k + 1])
            heapq.heappush(heap, (total + loss[k + 1], k + 1, mask ^ bit))
            heapq.heappush(heap, (total + loss[k + 1] - loss[k], k + 1, mask ^ bit ^ (1 << int(order[k]))))
    masks = np.unique(np.array([m for _, m in found], np.int64))
    p = total_particularity(masks, mask0, weights)
    return masks[np.lexsort((masks, np.bitwise_count(masks ^ mask0), -p))][:count]
