"""Cost and accuracy of a release against the exact result."""

from __future__ import annotations

from collections.abc import Mapping, Set

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Floor of relative error, as a share of the number of transactions. Fixed value.
ERROR_FLOOR = 0.005


def f_score(released: Set[frozenset], truth: Set[frozenset], k: int) -> float:
    """Share of the k true itemsets that were released."""
    return len(set(released) & set(truth)) / k


def f_score_ties(supports: Mapping[frozenset, int], tau: int, k: int) -> float:
    """Released sets that are as frequent as the k-th: any of several tied sets counts."""
    return min(k, sum(n >= tau for n in supports.values())) / k


def average_relative_error(released: Mapping[frozenset, float], true: Mapping[frozenset, int], transactions: int, k: int) -> float:
    floor = ERROR_FLOOR * transactions
    return float(sum(abs(v - true[s]) / max(true[s], floor) for s, v in released.items()) / k)


def support_ratio(supports: Mapping[frozenset, int], truth: Mapping[frozenset, int]) -> float:
    """Total support of the released sets over that of the true ones."""
    return sum(supports.values()) / max(1, sum(truth.values()))


def error_variance(n_bases: int, eps: float, bins: int) -> float:
    """Variance of a sum of so many bins."""
    return 2 * n_bases**2 / eps**2 * bins


def scores_frame(released: DataFrame, truth: DataFrame, k: int, transactions: int) -> DataFrame:
    """One row of all measures from (itemset, estimate, n) and (itemset, n)."""
    hit = released.join(truth.select("itemset", F.lit(1).alias("hit")), "itemset", "left")
    tau = truth.agg(F.min("n").alias("tau"), F.sum("n").alias("total"))
    floor = F.lit(ERROR_FLOOR * transactions)
    return hit.join(tau, F.lit(True)).agg(
        F.round(F.sum(F.coalesce("hit", F.lit(0))) / k, 6).alias("f_score"),
        F.round(F.least(F.sum(F.when(F.col("n") >= F.col("tau"), 1).otherwise(0)), F.lit(k)) / k, 6).alias("f_score_ties"),
        F.round(F.sum(F.abs(F.col("estimate") - F.col("n")) / F.greatest(F.col("n"), floor)) / k, 6).alias("avg_relative_error"),
        F.round(F.sum("n") / F.max("total"), 6).alias("support_ratio"),
    )
