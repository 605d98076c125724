"""Three scores of a fill plan, each as a prefix statistic that never falls when a grade rises."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

SCORERS = ("min", "mean", "noisy_or")


def start(scorer: str, w: Column) -> Column:
    """Statistic of a plan of one element."""
    return w


def extend(scorer: str, stat: Column, w: Column, k: int) -> Column:
    """Statistic of k+1 elements from that of the first k."""
    if scorer == "min":
        return F.least(stat, w)
    if scorer == "mean":
        return (stat * k + w) / (k + 1)
    return 1 - (1 - stat) * (1 - w)


def score_arrays(scorer: str, weights: Column) -> Column:
    """Score of a plan held as an array of grades."""
    if scorer == "min":
        return F.array_min(weights)
    if scorer == "mean":
        return F.aggregate(weights, F.lit(0.0), lambda a, w: a + w) / F.size(weights)
    return 1 - F.aggregate(weights, F.lit(1.0), lambda a, w: a * (1 - w))


def score_rows(scorer: str, weight: str = "weight") -> Column:
    """Score of a plan held as rows, one pick each: an aggregate."""
    w = F.col(weight)
    return {"min": F.min(w), "mean": F.avg(w), "noisy_or": 1 - F.product(1 - w)}[scorer]


def tie_share(plans, score: str = "score"):
    """Share of plans at score 1: one full grade makes every noisy-or 1, so that ranking says nothing."""
    return plans.agg(F.avg((F.col(score) >= 1.0).cast("int")).alias("tie_share"))
