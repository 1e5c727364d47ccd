"""Experiments: every method over workloads, k, budgets and seeds, with all measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from shroudset.operators import baselines, metrics
from shroudset.operators.patterns import Patterns, pattern_table
from shroudset.plans.pipeline import MinerConfig, MinerResult, Prepared, mine_topk, prepare
from shroudset.sources.workloads import workload

#: Budgets of the reported comparisons and of our sweeps. Fixed values.
BUDGETS, SIZES = (0.05, 0.1, 0.2, 0.4, 0.8, 1.0), (50, 100, 150)

Method = Callable[[Prepared, int, float, object], MinerResult]

AS_DESCRIBED = MinerConfig()

#: The miner as described, a variant whose threshold and counts fit the truncated transactions, and baselines.
METHODS: dict[str, Method] = {
    "miner": lambda b, k, e, s: mine_topk(b, k, e, s, AS_DESCRIBED),
    "miner_adjusted": lambda b, k, e, s: mine_topk(b, k, e, s, MinerConfig(threshold_on="truncated", count_on="original")),
    "clique_basis": lambda b, k, e, s: baselines.clique_basis(b, k, e, s),
    "sample_pruned": lambda b, k, e, s: baselines.sample_pruned(b, k, e, s),
    "truncated_levelwise": lambda b, k, e, s: baselines.truncated_levelwise(b, k, e, s),
}

ABLATIONS: dict[str, MinerConfig] = {
    "as described": AS_DESCRIBED,
    "branches": MinerConfig(selector="branches"),
    "best_then_test": MinerConfig(selector="best_then_test"),
    "paying_dummy": MinerConfig(selector="paying_dummy"),
    "no known subsets": MinerConfig(use_known=False),
    "no merging": MinerConfig(merge=False),
    "no carry-over": MinerConfig(carry_over=False),
    "items by laplace": MinerConfig(items_by="lm"),
    "items by draws": MinerConfig(items_by="em"),
    "unbounded count": MinerConfig(bounded_count=False),
    "threshold on truncated": MinerConfig(threshold_on="truncated"),
    "counts on original": MinerConfig(count_on="original"),
}


def true_supports(base: Prepared, sets: set[frozenset[str]]) -> dict[frozenset[str], int]:
    """Supports on the original transactions of the released sets, over their items only."""
    items = sorted(set().union(*sets)) if sets else []
    patterns = Patterns(pattern_table(base.tx.df, items), items)
    place = {x: r for r, x in enumerate(items)}
    listed = sorted(sets, key=sorted)
    out = patterns.supports([sum(1 << place[x] for x in s) for s in listed])
    patterns.release()
    return {s: int(n) for s, n in zip(listed, out, strict=True)}


def measured(base: Prepared, result: MinerResult, k: int, transactions: int) -> dict[str, float]:
    truth = base.truth(k)
    named, true = result.named(), truth.named()
    supports = true_supports(base, set(named))
    return {
        "f_score": metrics.f_score(set(named), set(true), k), "f_score_ties": metrics.f_score_ties(supports, truth.tau, k),
        "avg_relative_error": metrics.average_relative_error(named, supports, transactions, k), "support_ratio": metrics.support_ratio(supports, true),
    }


def accuracy(spark: SparkSession, sf_dir: str, names: list[str], ks: list[int], budgets: list[float], seeds: list[int], methods: dict[str, Method] | None = None) -> DataFrame:
    """(workload, method, k, epsilon, seed, measures, candidates, bases, seconds)."""
    rows = []
    for name in names:
        base = prepare(workload(spark, sf_dir, name))
        n = base.tx.df.count()
        for k in ks:
            for method, run in (methods or METHODS).items():
                for eps in budgets:
                    for seed in seeds:
                        began = time.time()
                        result = run(base, k, eps, seed)
                        took = time.time() - began
                        m = measured(base, result, k, n)
                        rows.append((name, method, k, eps, seed, m["f_score"], m["f_score_ties"], m["avg_relative_error"], m["support_ratio"], int(result.trace.get("candidates", 0)), int(result.trace.get("merged", result.trace.get("bases", 0))), took))
    return spark.createDataFrame(rows, "workload string, method string, k int, epsilon double, seed int, f_score double, f_score_ties double, avg_relative_error double, support_ratio double, candidates int, bases int, seconds double")


def ablation(spark: SparkSession, sf_dir: str, name: str, k: int, budgets: list[float], seeds: list[int]) -> DataFrame:
    methods = {label: (lambda b, kk, e, s, cfg=cfg: mine_topk(b, kk, e, s, cfg)) for label, cfg in ABLATIONS.items()}
    return accuracy(spark, sf_dir, [name], [k], budgets, seeds, methods)


def convergence(spark: SparkSession, sf_dir: str, name: str, ks: list[int], seeds: list[int]) -> DataFrame:
    """Up to budgets at which the exact result is expected."""
    methods = {m: METHODS[m] for m in ("miner", "miner_adjusted")}
    return accuracy(spark, sf_dir, [name], ks, [1.0, 10.0, 100.0], seeds, methods)

