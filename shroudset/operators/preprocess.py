"""Private parameters before the search: truncation length, itemset size, number of frequent items, the items."""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from shroudset.functions.noise import sub_key, uniform_column
from shroudset.operators.budget import KEEP_WHOLE
from shroudset.operators.mechanisms import exp_mech, exp_mech_classes, exp_mech_topc, laplace, prefix_total


@dataclass(frozen=True)
class Randomness:
    seed: object = 0
    noise: str = "laplace"  # laplace, geometric (integer values only), off
    secret: bool = False

    @property
    def mode(self) -> str:
        return "off" if self.noise == "off" else "on"


def length_histogram(tx: DataFrame, cap: int) -> DataFrame:
    """(len, n) for len 1..cap; longer transactions count at cap."""
    spark = tx.sparkSession
    counts = tx.select(F.least(F.size("items"), F.lit(cap)).alias("len")).groupBy("len").agg(F.count("*").alias("n"))
    return counts.join(spark.range(1, cap + 1).select(F.col("id").cast("int").alias("len")), "len", "right").select("len", F.coalesce("n", F.lit(0)).alias("n"))


def noisy_length_histogram(tx: DataFrame, eps: float, cap: int, rnd: Randomness) -> DataFrame:
    """Integer noise on every length, also on those that do not occur."""
    noise = "off" if rnd.noise == "off" else "geometric"
    return laplace(length_histogram(tx, cap), "n", 1, eps, ["len"], rnd.seed, "length", noise=noise, secret=rnd.secret)


def choose_length(tx: DataFrame, eps: float, cap: int, rnd: Randomness, quantile: float = KEEP_WHOLE) -> DataFrame:
    """One row (l): the least length with a noisy share of `quantile` at or below it; cap if there is none."""
    sums = prefix_total(noisy_length_histogram(tx, eps, cap, rnd), "noisy", "len", "below")
    total = sums.withColumn("total", F.sum("noisy").over(W.partitionBy()))
    reached = total.filter((F.col("total") > 0) & (F.col("below") >= quantile * F.col("total")))
    return reached.agg(F.coalesce(F.min("len"), F.lit(cap)).cast("long").alias("l"))


def truncate(tx: DataFrame, length: int, seed: object, secret: bool = False) -> DataFrame:
    """Longer transactions keep `length` items of least keyed hash, others are untouched. Narrow.

    secret: the key reaches the workers in a broadcast and is in no plan.
    """
    if secret:
        shared = tx.sparkSession.sparkContext.broadcast(sub_key(seed, "truncate"))

        @F.pandas_udf("array<string>")
        def shortened(tids: pd.Series, items: pd.Series) -> pd.Series:
            def kept(tid: str, all_: list[str]) -> list[str]:
                return sorted(sorted(all_, key=lambda x: (hashlib.sha256(f"{shared.value}|{tid}|{x}".encode()).digest(), x))[:length])

            return pd.Series([kept(t, list(x)) for t, x in zip(tids, items, strict=True)], dtype=object)

        return tx.select("tid", F.when(F.size("items") > length, shortened("tid", "items")).otherwise(F.col("items")).alias("items"))

    def key(x: Column) -> Column:
        return F.md5(F.concat_ws("|", F.lit(str(seed)), F.lit("truncate"), F.col("tid"), x))

    few = F.slice(F.array_sort(F.transform("items", lambda x: F.struct(key(x).alias("h"), x.alias("x")))), 1, length)
    kept = F.array_sort(F.transform(few, lambda s: s["x"]))
    return tx.select("tid", F.when(F.size("items") > length, kept).otherwise(F.col("items")).alias("items"))


def choose_size(y: DataFrame, tau: float, eps: float, rnd: Randomness) -> DataFrame:
    """One row of (i, y): the size whose best support is close to tau. The score may move either way."""
    scored = y.withColumn("gap", -F.abs(F.col("y") - F.lit(float(tau))))
    return exp_mech(scored, "gap", 1, eps, ["i"], rnd.seed, one_directional=False, name="size", noise=rnd.mode, secret=rnd.secret).drop("gap")


def support_histogram(supports: DataFrame, limit: int | None = None) -> DataFrame:
    """(n, items, first, last): classes of items of equal support and their ranks, from 1, most frequent first.

    limit: ranks beyond it are not outcomes.
    """
    classes = supports.groupBy("n").agg(F.count("*").alias("items"))
    w = W.orderBy(F.desc("n")).rowsBetween(W.unboundedPreceding, 0)
    ranked = classes.withColumn("last", F.sum("items").over(w)).withColumn("first", F.col("last") - F.col("items") + 1)
    if limit is not None:
        ranked = ranked.filter(F.col("first") <= limit).withColumn("last", F.least("last", F.lit(limit)))
    return ranked.select("n", (F.col("last") - F.col("first") + 1).alias("items"), "first", "last")


def choose_count(supports: DataFrame, tau: float, eps: float, rnd: Randomness, limit: int | None = None) -> DataFrame:
    """One row (lam): the rank of an item whose support is close to tau, drawn by classes of equal support."""
    scored = support_histogram(supports, limit).withColumn("gap", -F.abs(F.col("n") - F.lit(float(tau))))
    drawn = exp_mech_classes(scored, "gap", "items", 1, eps, ["n"], rnd.seed, one_directional=False, name="count", noise=rnd.mode, secret=rnd.secret)
    if rnd.mode == "off":
        # Without noise the last rank of the closest class: all items of that support are wanted.
        return drawn.select(F.col("last").alias("lam"))
    return drawn.select((F.col("first") + F.col("place")).alias("lam"))


def items_by_laplace(supports: DataFrame, length: int, lam: int, eps: float, rnd: Randomness) -> DataFrame:
    """lam items of largest noisy support; one transaction changes at most `length` supports."""
    noisy = laplace(supports, "n", length, eps, ["item"], rnd.seed, "items", noise=rnd.noise, secret=rnd.secret)
    return noisy.orderBy(F.desc("noisy"), F.asc("item")).limit(lam).select("item")


def items_by_draws(supports: DataFrame, lam: int, eps: float, rnd: Randomness) -> DataFrame:
    """lam draws without replacement, frequent items being likely; supports move one way."""
    return exp_mech_topc(supports, "n", lam, 1, eps, ["item"], rnd.seed, one_directional=True, name="items", noise=rnd.mode, secret=rnd.secret).select("item")


def frequent_items(supports: DataFrame, length: int, lam: int, eps: float, rnd: Randomness, mechanism: str = "auto") -> tuple[list[str], str]:
    """The items to search over, most frequent names first come by the mechanism, and which one it was."""
    use = mechanism if mechanism != "auto" else ("lm" if length < lam else "em")
    chosen = items_by_laplace(supports, length, lam, eps, rnd) if use == "lm" else items_by_draws(supports, lam, eps, rnd)
    return [r["item"] for r in chosen.collect()], use
