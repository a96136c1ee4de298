"""What an answer costs: a blend of how far k grows and how many keywords change."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

DIGITS = 12


def k_prime(rank: int, k0: int) -> int:
    """The least k that shows an object of this rank: keywords fixed, nothing smaller than k0 is needed."""
    return max(rank, k0)


def penalty(rank: int, d: int, k0: int, r0: int, n: int, lam: float) -> float:
    """lam * growth of k over the growth that the old keywords need, plus (1 - lam) * edited share of the universe."""
    grown = lam * (max(0, rank - k0) / (r0 - k0)) if r0 > k0 else 0.0
    return round(grown + (1.0 - lam) * (d / n if n else 0.0), DIGITS)


def penalty_column(rank: Column, d: Column, k0: int, r0: int, n: int, lam: float) -> Column:
    grown = F.greatest(F.lit(0), rank - F.lit(k0)).cast("double") / F.lit(float(r0 - k0))
    return F.round(F.lit(lam) * grown + F.lit(1.0 - lam) * (d.cast("double") / F.lit(float(n))), DIGITS)


def text_cost(d: int, n: int, lam: float) -> float:
    """The part of the penalty that d edits cost whatever the rank."""
    return round((1.0 - lam) * (d / n if n else 0.0), DIGITS)


def rank_limit(best: float, d: int, k0: int, r0: int, n: int, lam: float) -> float:
    """The worst rank at which d edits still cost no more than ``best``; infinite if k costs nothing, -1 if the edits alone cost more."""
    left = best - (1.0 - lam) * (d / n if n else 0.0)
    if left < -1e-9:
        return -1.0
    if lam == 0.0:
        return math.inf
    return float(math.floor(k0 + (r0 - k0) * max(left, 0.0) / lam + 1e-9))


def rank_limit_column(best: float, d: Column, k0: int, r0: int, n: int, lam: float) -> Column:
    left = F.lit(best) - F.lit(1.0 - lam) * (d.cast("double") / F.lit(float(n)))
    limit = F.floor(F.lit(k0) + F.lit(float(r0 - k0)) * F.greatest(left, F.lit(0.0)) / F.lit(lam) + 1e-9)
    return F.when(left < -1e-9, F.lit(-1).cast("long")).otherwise(limit.cast("long"))


def penalty_interval(low: int, high: int, d: int, k0: int, r0: int, n: int, lam: float) -> tuple[float, float]:
    return penalty(low, d, k0, r0, n, lam), penalty(high, d, k0, r0, n, lam)
