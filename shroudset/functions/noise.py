"""Keyed randomness as expressions, in Spark, Python and SQL alike.

Every draw is a function of a seed and labels, never of partitions or row order, so results are the same
after a retry and under any parallelism. A public seed makes a run repeatable and therefore not private;
`fresh_seed` gives a secret one, used with `secret=True`: the draw then happens in a Python worker that
receives the key in a broadcast, so that it shows up in no plan.
"""

from __future__ import annotations

import hashlib
import math
import secrets

import pandas as pd
from pyspark import SparkContext
from pyspark.sql import Column
from pyspark.sql import functions as F

#: Bits of a draw: 13 hex digits.
_SCALE = float(1 << 52)


def fresh_seed() -> str:
    """256 secret bits."""
    return secrets.token_hex(32)


def sub_key(key: object, step: str) -> str:
    """A key of its own for a step or a release; it tells nothing about the key it comes from."""
    return hashlib.sha256(f"{key}|{step}".encode()).hexdigest()


def label(seed: object, *parts: object) -> str:
    return "|".join(str(p) for p in (seed, *parts))


def uniform(seed: object, *parts: object) -> float:
    """A number in (0, 1)."""
    return (int(hashlib.md5(label(seed, *parts).encode()).hexdigest()[:13], 16) + 0.5) / _SCALE


def laplace(u: float, scale: float) -> float:
    return -scale * math.copysign(1.0, u - 0.5) * math.log(1 - 2 * abs(u - 0.5))


def gumbel(u: float) -> float:
    return -math.log(-math.log(u))


def uniform_column(seed: object, *parts: Column | str | int, secret: bool = False) -> Column:
    """Column of draws; strings and numbers are labels, columns are read as text."""
    columns = [p.cast("string") if isinstance(p, Column) else F.lit(str(p)) for p in parts]
    if secret:
        shared = SparkContext.getOrCreate().broadcast(sub_key(seed, "draws"))

        @F.pandas_udf("double")
        def draw(labels: pd.Series) -> pd.Series:
            return labels.map(lambda x: (int(hashlib.sha256(f"{shared.value}|{x}".encode()).hexdigest()[:13], 16) + 0.5) / _SCALE)

        return draw(F.concat_ws("|", *columns))
    digits = F.substring(F.md5(F.concat_ws("|", F.lit(str(seed)), *columns)), 1, 13)
    return (F.conv(digits, 16, 10).cast("bigint") + F.lit(0.5)) / F.lit(_SCALE)


def laplace_column(u: Column, scale: float | Column) -> Column:
    s = scale if isinstance(scale, Column) else F.lit(float(scale))
    return -s * F.signum(u - 0.5) * F.log(1 - 2 * F.abs(u - 0.5))


def gumbel_column(u: Column) -> Column:
    return -F.log(-F.log(u))


def geometric_column(u1: Column, u2: Column, scale: float) -> Column:
    """Difference of two geometric numbers of the same ratio exp(-1 / scale): integer noise."""
    return F.floor(-F.log(u1) * scale) - F.floor(-F.log(u2) * scale)


def sql_uniform(seed: object, *parts: str) -> str:
    """The same draw as SQL; parts are SQL expressions of text."""
    text = " || '|' || ".join([f"'{seed}'", *parts])
    return f"(((('0x' || substr(md5({text}), 1, 13))::BIGINT)::DOUBLE + 0.5) / {_SCALE!r}::DOUBLE)"


def sql_laplace(u: str, scale: float | str) -> str:
    return f"(-({scale}) * sign({u} - 0.5::DOUBLE) * ln(1 - 2 * abs({u} - 0.5::DOUBLE)))"


def sql_gumbel(u: str) -> str:
    return f"(-ln(-ln({u})))"
