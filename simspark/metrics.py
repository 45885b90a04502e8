"""Counts and ratios that runs report."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass
class QueryMetrics:
    """Page requests, rows delivered by engines, engine calls and seconds of one run."""

    fetches: int = 0
    tuples: int = 0
    calls: int = 0
    seconds: float = 0.0
    stages: list[dict] = field(default_factory=list)


def compare(naive: QueryMetrics, other: QueryMetrics) -> dict[str, float]:
    """How many times less the other run took."""
    return {k: getattr(naive, k) / max(getattr(other, k), 1e-9) for k in ("fetches", "tuples", "calls", "seconds")}


def q_error(estimate: float, actual: float) -> float:
    a, b = max(estimate, 1e-9), max(actual, 1e-9)
    return max(a / b, b / a)


def recall_at(exact: DataFrame, other: DataFrame, key: str = "o_id") -> float:
    """Share of the exact answer that the other answer holds."""
    total = exact.select(key).distinct()
    n = total.count()
    return total.join(other.select(key).distinct(), key, "left_semi").count() / n if n else 1.0


def precision_at_k(ranked: DataFrame, labels: DataFrame, k: int, score: str = "score", relevant: str = "quality") -> DataFrame:
    """One row: labelled objects among the k best, relevant ones, and their share."""
    best = ranked.orderBy(F.desc(score), "o_id").limit(k)
    hit = best.join(labels, best["o_id"] == labels["doc_id"], "left").agg(F.count(relevant).alias("labelled"), F.coalesce(F.sum(F.col(relevant)), F.lit(0)).alias("relevant"))
    return hit.withColumn("precision", F.round(F.try_divide("relevant", "labelled"), 6))
