"""Projected transactions: distinct bit patterns over a ranked item list, with counts."""

from __future__ import annotations

import numpy as np
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from shroudset.functions.masks import WORD, bits, contains, encode, has_bit, n_words, words

#: Distinct patterns up to which they are gathered once, and bits of all of them (documented bounds); above, supports are Spark jobs.
GATHER, GATHER_BITS = 2_000_000, 300_000_000

#: Patterns that are summed up at a time.
ROWS = 1 << 14


def pattern_table(tx: DataFrame, ranked: list[str]) -> DataFrame:
    """(mask array<bigint>, cnt) of (tid, items): a narrow map and one aggregate that combines in the tasks.

    Transactions without any of the items are the empty pattern.
    """
    return tx.select(encode(F.col("items"), ranked).alias("mask")).groupBy("mask").agg(F.count("*").alias("cnt"))


class Patterns:
    """Supports of itemsets over a pattern table, from gathered arrays or by batches of Spark aggregates."""

    def __init__(self, df: DataFrame, items: list[str], gather: int = GATHER) -> None:
        self.items, self.n = items, len(items)
        self.df = df.persist(StorageLevel.MEMORY_AND_DISK)
        self.size = self.df.count()
        self.jobs = 1
        self.bits: np.ndarray | None = None
        if self.size <= gather and self.size * self.n <= GATHER_BITS:
            table = self.df.toArrow()
            flat = np.asarray(table.column("mask").combine_chunks().flatten(), dtype=np.int64).reshape(-1, n_words(self.n)) if self.size else np.zeros((0, n_words(self.n)), dtype=np.int64)
            self.bits = np.zeros((len(flat), self.n), dtype=bool)
            for r in range(self.n):
                self.bits[:, r] = (flat[:, r // WORD] >> (r % WORD)) & 1
            self.cnt = np.asarray(table.column("cnt"), dtype=np.float64)

    def _sums(self, rows: np.ndarray) -> np.ndarray:
        """Supports of all items over some patterns, block by block, for a product needs them as numbers."""
        out = np.zeros(self.n)
        for x in range(0, len(rows), ROWS):
            some = rows[x : x + ROWS]
            out += self.cnt[some] @ self.bits[some]
        return np.rint(out).astype(np.int64)

    def release(self) -> None:
        self.df.unpersist()

    def children(self, sets: list[int]) -> list[np.ndarray]:
        """For each set s the supports of s + {r} for every rank r (those of s itself where r is in s)."""
        if self.bits is not None:
            out = []
            for s in sets:
                rows = np.arange(len(self.bits))
                for r in bits(s):
                    rows = rows[self.bits[rows, r]]
                out.append(self._sums(rows))
            return out
        out = []
        for at in range(0, len(sets), 64):  # one job for a batch of the frontier
            part = sets[at : at + 64]
            self.jobs += 1
            listed = F.array(*[F.when(contains(F.col("mask"), words(s, n_words(self.n))), F.lit(k)) for k, s in enumerate(part)])
            hit = self.df.select("mask", "cnt", F.explode(F.array_compact(listed)).alias("k"))
            sums = hit.groupBy("k").agg(*[F.sum(F.when(has_bit(F.col("mask"), r), F.col("cnt")).otherwise(0)).alias(f"s{r}") for r in range(self.n)]).collect()
            found = {row["k"]: np.asarray(row[1:], dtype=np.int64) for row in sums}
            out += [found.get(k, np.zeros(self.n, dtype=np.int64)) for k in range(len(part))]
        return out

    def supports(self, sets: list[int]) -> np.ndarray:
        if not sets:
            return np.zeros(0, dtype=np.int64)
        heads = [(s & ~(1 << (s.bit_length() - 1)), s.bit_length() - 1) for s in sets]
        out, by_head = np.zeros(len(sets), dtype=np.int64), {}
        for k, (h, _) in enumerate(heads):
            by_head.setdefault(h, []).append(k)
        names = list(by_head)
        for at in range(0, len(names), 256):  # sets that differ in their last item share a row of sums
            for h, sums in zip(names[at : at + 256], self.children(names[at : at + 256]), strict=True):
                for k in by_head[h]:
                    out[k] = sums[heads[k][1]]
        return out

    def names(self, mask: int) -> list[str]:
        return [self.items[r] for r in bits(mask)]
