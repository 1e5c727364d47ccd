"""Privacy budget: shares, ledger and sensitivities."""

from __future__ import annotations

from dataclasses import dataclass, field
from math import comb

from pyspark.sql import DataFrame, SparkSession

#: Shares of preprocessing, search and release, and the part of half the search share that hides the threshold. Fixed values.
SHARES, THRESHOLD_SHARE = (0.15, 0.5, 0.35), 0.25

#: Target share of transactions that truncation leaves whole. Fixed value.
KEEP_WHOLE = 0.85


def split_budget(eps: float) -> dict[str, float]:
    """Budget of every step; the search half is threshold + selection."""
    pre, search, release = (s * eps for s in SHARES)
    half = search / 2
    return {"length": pre / 3, "size": pre / 3, "count": pre / 3, "items": half, "threshold": half * THRESHOLD_SHARE, "selection": half * (1 - THRESHOLD_SHARE), "release": release}


class OverBudget(RuntimeError):
    """A step would pass the total."""


@dataclass
class Ledger:
    """What was spent where. Sequential steps add up; a parallel group on disjoint records costs its maximum."""

    total: float
    unit: str = "transaction"
    rows: list[tuple[str, str, float, str, float]] = field(default_factory=list)

    @property
    def spent(self) -> float:
        return sum(r[2] for r in self.rows)

    def spend(self, step: str, eps: float, mechanism: str, sensitivity: float = 1.0, parent: str = "") -> float:
        if self.spent + eps > self.total * (1 + 1e-9):
            raise OverBudget(f"{step}: {self.spent + eps} of {self.total}")
        self.rows.append((step, parent, float(eps), mechanism, float(sensitivity)))
        return eps

    def parallel(self, step: str, parts: list[float], mechanism: str) -> float:
        """Parts run on disjoint sets of records."""
        return self.spend(step, max(parts, default=0.0), mechanism)

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(*r, self.unit) for r in self.rows], "step string, parent string, epsilon double, mechanism string, sensitivity double, unit string")


def sensitivity(query: str, *, length: int = 1, bases: int = 1) -> float:
    """L1 change by one added or removed transaction (of at most `length` items where that matters)."""
    return {
        "support": 1, "singletons": length, "pairs": comb(length, 2), "lengths": 1, "threshold": 1,
        "size_gap": 1, "count_gap": 1, "bins_of_one_basis": 1, "bins": bases,
    }[query]


def size_bound(k: int) -> int:
    """Items of the largest itemset among k: all its non-empty subsets are at least as frequent."""
    return (k + 1).bit_length() - 1


def extension_cases(k: int, m: int, disjoint: bool = False) -> tuple[int, int, int]:
    """Paid extensions in three shapes of the k most frequent sets, one of which has m items.

    The other sets come from further sets of size m that share all but one item with it; each alone;
    or from sets of size m apart from each other. The last counts 2**(m-1) sets for each of them
    (disjoint=True: all 2**m - 1).
    """
    rest = max(0, k - (2**m - 1))
    sharing = -(-rest // (2 ** (m - 1) - 1)) if m > 1 else 0
    apart = -(-rest // (2**m - 1 if disjoint else 2 ** (m - 1))) * m
    return m + sharing, m + rest, m + apart


def estimate_extensions(k: int, m: int, disjoint: bool = False) -> int:
    """Mean of the three cases, rounded, at least 1 and below k; 0 where no search is needed."""
    if m <= 1:
        return 0
    return max(1, min(k - 1, int(sum(extension_cases(k, m, disjoint)) / 3 + 0.5)))
