"""Private building blocks as DataFrame operators."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from shroudset.functions.noise import geometric_column, gumbel_column, laplace_column, uniform_column


def _keys(keys: list[str], name: str) -> list[Column | str]:
    return [name, *[F.col(k) for k in keys]]


def laplace(df: DataFrame, value: str, sensitivity: float, eps: float, keys: list[str], seed: object, name: str = "laplace", out: str = "noisy", noise: str = "laplace", secret: bool = False) -> DataFrame:
    """Adds out = value + noise of scale sensitivity / eps; one draw for each key. noise: laplace, geometric, off."""
    scale = sensitivity / eps if eps else 0.0
    if noise == "off":
        return df.withColumn(out, F.col(value).cast("double"))
    if noise == "geometric":
        draws = [uniform_column(seed, *_keys(keys, f"{name}{k}"), secret=secret) for k in (1, 2)]
        return df.withColumn(out, (F.col(value) + geometric_column(*draws, scale)).cast("double"))
    return df.withColumn(out, F.col(value) + laplace_column(uniform_column(seed, *_keys(keys, name), secret=secret), scale))


def _rate(eps: float, sensitivity: float, one_directional: bool) -> float:
    """Exponent for each unit of score; scores that all move one way need no factor of two."""
    return eps / (sensitivity * (1 if one_directional else 2))


def perturbed(df: DataFrame, score: str, rate: float, keys: list[str], seed: object, name: str, noise: str = "on", secret: bool = False, weight: str | None = None) -> DataFrame:
    """Adds __race: rate * score + Gumbel noise (+ log of the class weight); the largest is an exact draw."""
    race = rate * F.col(score)
    if noise != "off":
        race = race + gumbel_column(uniform_column(seed, *_keys(keys, name), secret=secret))
        if weight:
            race = race + F.log(F.col(weight).cast("double"))
    return df.withColumn("__race", race)


def exp_mech(df: DataFrame, score: str, sensitivity: float, eps: float, keys: list[str], seed: object, *, one_directional: bool, name: str = "em", noise: str = "on", secret: bool = False) -> DataFrame:
    """One row, drawn with weight exp(rate * score)."""
    return exp_mech_topc(df, score, 1, sensitivity, eps, keys, seed, one_directional=one_directional, name=name, noise=noise, secret=secret)


def exp_mech_topc(df: DataFrame, score: str, c: int, sensitivity: float, eps: float, keys: list[str], seed: object, *, one_directional: bool, name: str = "em", noise: str = "on", secret: bool = False) -> DataFrame:
    """c rows without replacement, eps / c each, in one pass: the c largest perturbed scores."""
    raced = perturbed(df, score, _rate(eps / max(c, 1), sensitivity, one_directional), keys, seed, name, noise, secret)
    return raced.orderBy(F.desc("__race"), *[F.asc(k) for k in keys]).limit(c).drop("__race")


def exp_mech_classes(df: DataFrame, score: str, n: str, sensitivity: float, eps: float, keys: list[str], seed: object, *, one_directional: bool, name: str = "emc", noise: str = "on", secret: bool = False) -> DataFrame:
    """One class of n equally scored outcomes each, with weight n * exp(...), and a uniform place in it (from 0)."""
    raced = perturbed(df, score, _rate(eps, sensitivity, one_directional), keys, seed, name, noise, secret, weight=n)
    best = raced.orderBy(F.desc("__race"), *[F.asc(k) for k in keys]).limit(1).drop("__race")
    place = F.lit(0).cast("bigint") if noise == "off" else F.least(F.floor(uniform_column(seed, f"{name}-place", secret=secret) * F.col(n)), F.col(n) - 1)
    return best.withColumn("place", place)


def prefix_total(df: DataFrame, value: str, order: str, out: str) -> DataFrame:
    """Running total of a short, bounded table."""
    return df.withColumn(out, F.sum(value).over(W.orderBy(order).rowsBetween(W.unboundedPreceding, 0)))
