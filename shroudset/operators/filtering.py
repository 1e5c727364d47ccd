"""Release: merging of bases, noisy bins, supports of candidates from bins, final choice."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from shroudset.functions.masks import bits, n_words, words
from shroudset.operators.mechanisms import laplace
from shroudset.operators.preprocess import Randomness

#: Items of a basis at most: it has 2**12 - 1 bins.
MAX_BASIS = 12


def precision(base: int, sets: np.ndarray) -> np.ndarray:
    """1 / number of bins summed for each set (rows of item bits) inside the base, 0 outside it."""
    inside = np.zeros(sets.shape[1], dtype=bool)
    inside[bits(base)] = True
    covered = ~(sets & ~inside).any(axis=1)
    return np.where(covered, 2.0 ** (sets.sum(axis=1) - float(base.bit_count())), 0.0)


def as_rows(sets: list[int], n: int) -> np.ndarray:
    out = np.zeros((len(sets), n), dtype=bool)
    for k, s in enumerate(sets):
        out[k, bits(s)] = True
    return out


def objective(total: np.ndarray, n_bases: int, eps: float = 1.0) -> float:
    """Sum of error variances: every bin carries noise of scale n_bases / eps."""
    return float(2 * n_bases**2 / eps**2 * (1 / total).sum())


def combine_bases(bases: list[int], sets: list[int], n: int, max_basis: int = MAX_BASIS) -> list[int]:
    """Merges pairs of bases as long as that lowers the total error of `sets`; looks at no data.

    Precisions add up over bases, so a merge changes the total by three known rows. Bases that lie in
    the merged one are dropped in the same step.
    """
    bases = list(dict.fromkeys(bases))
    rows = as_rows(sets, n)
    table = [precision(b, rows) for b in bases]
    if not bases:
        return bases
    total = np.sum(table, axis=0)
    covered = total > 0
    current = objective(total[covered], len(bases))
    cache: dict[int, np.ndarray] = {}
    while len(bases) > 1:
        best: tuple[float, int, list[int]] | None = None
        seen: set[int] = set()
        for i in range(len(bases)):
            for j in range(i + 1, len(bases)):
                union = bases[i] | bases[j]
                if union.bit_count() > max_basis or union in seen:
                    continue
                seen.add(union)
                gone = [t for t, b in enumerate(bases) if b & union == b]
                if union not in cache:
                    cache[union] = precision(union, rows)
                changed = total + cache[union] - sum(table[t] for t in gone)
                value = objective(changed[covered], len(bases) - len(gone) + 1)
                if value < current * (1 - 1e-12) and (best is None or value < best[0]):
                    best = value, union, gone
        if best is None:
            break
        current, union, gone = best
        total = total + cache[union] - sum(table[t] for t in gone)
        bases = [b for t, b in enumerate(bases) if t not in gone] + [union]
        table = [p for t, p in enumerate(table) if t not in gone] + [cache[union]]
    return bases


def basis_bins(patterns: DataFrame, bases: list[int], n_items: int, full: bool = True) -> DataFrame:
    """(basis, bin, n): transactions by their intersection with each basis, in one pass for all bases.

    bin numbers the subsets of a basis: bit j is its j-th item. full=True also has the bins of no
    transaction, whose absence would otherwise show.
    """
    spark = patterns.sparkSession
    cells = []
    for k, b in enumerate(bases):
        code = F.lit(0).cast("bigint")
        for j, r in enumerate(bits(b)):
            w = F.lit(words(1 << r, n_words(n_items))[r // 63]).cast("bigint")
            code = code + F.when(F.col("mask")[r // 63].bitwiseAND(w) == w, F.lit(1 << j).cast("bigint")).otherwise(F.lit(0).cast("bigint"))
        cells.append(F.struct(F.lit(k).alias("basis"), code.alias("bin")))
    if not cells:
        return spark.createDataFrame([], "basis int, bin long, n long")
    counts = patterns.select("cnt", F.explode(F.array(*cells)).alias("c")).groupBy(F.col("c.basis").alias("basis"), F.col("c.bin").alias("bin")).agg(F.sum("cnt").alias("n")).filter("bin > 0")
    if not full:
        return counts
    sizes = F.array(*[F.struct(F.lit(k).alias("basis"), F.lit((1 << b.bit_count()) - 1).cast("bigint").alias("last")) for k, b in enumerate(bases)])
    every = spark.range(1).select(F.explode(sizes).alias("s")).select(F.col("s.basis").alias("basis"), F.explode(F.sequence(F.lit(1).cast("bigint"), F.col("s.last"))).alias("bin"))
    return counts.join(every, ["basis", "bin"], "right").select("basis", "bin", F.coalesce("n", F.lit(0)).alias("n"))


def noisy_bins(bins: DataFrame, n_bases: int, eps: float, rnd: Randomness) -> DataFrame:
    """A transaction falls into one bin of every basis, so the sensitivity is the number of bases."""
    return laplace(bins, "n", n_bases, eps, ["basis", "bin"], rnd.seed, "bins", noise=rnd.noise, secret=rnd.secret)


def supports_from_bins(bins: DataFrame, candidates: DataFrame, value: str = "noisy") -> DataFrame:
    """(basis, bin, size, support, weight) of candidate sets given as (basis, bin): sum over bins that contain them."""
    c, b = candidates.alias("c"), bins.alias("b")
    over = c.join(b, (F.col("c.basis") == F.col("b.basis")) & (F.col("b.bin").bitwiseAND(F.col("c.bin")) == F.col("c.bin")))
    return over.groupBy(*[F.col(f"c.{x}").alias(x) for x in candidates.columns]).agg(F.sum(f"b.{value}").alias("support"), F.count("*").alias("n_bins"))


@dataclass
class Estimate:
    mask: int
    support: float
    variance: float


def estimates(noisy: dict[tuple[int, int], float], bases: list[int], sets: list[int], n_bases: int, eps: float) -> list[Estimate]:
    """Support of every set: sums of bins of each basis that holds it, averaged by inverse variance.

    Works on released numbers only. Superset sums of a basis are taken for all its subsets at once.
    """
    sums = []
    for k, b in enumerate(bases):
        size = b.bit_count()
        v = np.zeros(1 << size)
        for c in range(1, 1 << size):
            v[c] = noisy.get((k, c), 0.0)
        cube = v.reshape([2] * size) if size else v
        for axis in range(size):
            lower = [slice(None)] * size
            upper = list(lower)
            lower[axis], upper[axis] = 0, 1
            cube[tuple(lower)] += cube[tuple(upper)]
        sums.append(cube.reshape(-1))
    out = []
    for s in sets:
        weight = value = 0.0
        for k, b in enumerate(bases):
            if b & s == s:
                code = sum(1 << j for j, r in enumerate(bits(b)) if s >> r & 1)
                w = 2.0 ** (s.bit_count() - b.bit_count())
                weight, value = weight + w, value + w * sums[k][code]
        if weight:
            out.append(Estimate(s, value / weight, (2 * n_bases**2 / eps**2 / weight) if eps else 0.0))
    return out


def select_topk(found: list[Estimate], k: int) -> list[Estimate]:
    """The k sets of largest estimate; all of them if there are no more than k."""
    return sorted(found, key=lambda e: (-e.support, e.mask.bit_count(), bits(e.mask)))[:k]
