"""Itemsets as bit masks: Python integers on the driver, arrays of 63-bit words in Spark."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

WORD = 63


def n_words(n_items: int) -> int:
    return max(1, -(-n_items // WORD))


def words(mask: int, n: int) -> list[int]:
    return [(mask >> (WORD * k)) & ((1 << WORD) - 1) for k in range(n)]


def from_words(parts: list[int]) -> int:
    return sum(w << (WORD * k) for k, w in enumerate(parts))


def bits(mask: int) -> list[int]:
    """Ranks in a mask, ascending."""
    out = []
    while mask:
        low = mask & -mask
        out.append(low.bit_length() - 1)
        mask ^= low
    return out


def subsets(mask: int) -> Iterator[int]:
    """Non-empty subsets."""
    part = mask
    while part:
        yield part
        part = (part - 1) & mask


def register_table_functions(spark: SparkSession) -> None:
    """SQL table functions over a mask of one word: bins(mask) gives all its parts, the empty one too, subsets(mask) the others.

    Native expressions: the parts double with each bit of the mask. Null: no rows.
    """
    ranks = f"filter(sequence(0, {WORD - 1}), r -> (shiftright(mask, r) & 1) = 1)"
    parts = f"aggregate({ranks}, array(0L), (a, r) -> concat(a, transform(a, x -> x | shiftleft(1L, r))))"
    for name, wanted in (("bins", parts), ("subsets", f"filter({parts}, x -> x > 0)")):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(mask BIGINT) RETURNS TABLE (part BIGINT) RETURN SELECT explode({wanted})")


def encode(items: Column, ranked: list[str]) -> Column:
    """array<bigint> with bit r set where items holds ranked[r]; narrow, no UDF."""
    known = F.array(*[F.lit(x) for x in ranked]) if ranked else F.array().cast("array<string>")
    ranks = F.transform(F.array_intersect(items, known), lambda x: F.array_position(known, x) - 1)
    # shiftleft takes a literal distance, so the word is summed from powers of two: each rank occurs once.
    powers = F.array(*[F.lit(1 << k).cast("bigint") for k in range(WORD)])

    def word(k: int) -> Column:
        inside = F.filter(ranks, lambda r: (r >= WORD * k) & (r < WORD * (k + 1)))
        return F.aggregate(inside, F.lit(0).cast("bigint"), lambda a, r: a + F.get(powers, (r - WORD * k).cast("int")))

    return F.array(*[word(k) for k in range(n_words(len(ranked)))])


def contains(mask: Column, other: list[int]) -> Column:
    """Whether every bit of the word list is in the mask column."""
    test = F.lit(True)
    for k, w in enumerate(other):
        if w:
            test = test & (mask[k].bitwiseAND(F.lit(w)) == F.lit(w))
    return test


def has_bit(mask: Column, rank: int) -> Column:
    w = F.lit(1 << (rank % WORD)).cast("bigint")
    return mask[rank // WORD].bitwiseAND(w) == w


def itemset_match(items: Column, itemset: list[str]) -> Column:
    """Whether an array column holds all items of a set; the empty set is in every one."""
    if not itemset:
        return F.lit(True)
    return F.size(F.array_except(F.array(*[F.lit(x) for x in itemset]), items)) == 0
