"""Exact frequent itemsets: ground truth, threshold, best support of each size."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from shroudset.functions.masks import WORD, bits, has_bit, n_words, words
from shroudset.operators.patterns import GATHER, Patterns, pattern_table


def item_supports(tx: DataFrame, universe: DataFrame | None = None) -> DataFrame:
    """(item, n): number of transactions with the item, 0 for universe items that never occur."""
    counts = tx.select(F.explode("items").alias("item")).groupBy("item").agg(F.count("*").alias("n"))
    if universe is None:
        return counts
    return counts.join(universe.select("item").distinct(), "item", "right").select("item", F.coalesce("n", F.lit(0)).alias("n"))


def top_items(supports: DataFrame, k: int) -> list[tuple[str, int]]:
    """The first k items by support, then name: no other can be in the k most frequent itemsets."""
    return [(r["item"], r["n"]) for r in supports.filter("n > 0").orderBy(F.desc("n"), F.asc("item")).limit(k).collect()]


@dataclass
class Truth:
    """The k most frequent itemsets in canonical order: support falling, size and then ranks rising."""

    sets: list[tuple[int, int]]  # mask over items, support
    items: list[str]
    tau: int  # support of the k-th; 0 if there are fewer

    @property
    def union_size(self) -> int:
        seen = 0
        for m, _ in self.sets:
            seen |= m
        return seen.bit_count()

    @property
    def longest(self) -> int:
        return max((m.bit_count() for m, _ in self.sets), default=0)

    def named(self) -> dict[frozenset[str], int]:
        return {frozenset(self.items[r] for r in bits(m)): n for m, n in self.sets}


def _order(entry: tuple[int, int]) -> tuple:
    return (-entry[1], entry[0].bit_count(), bits(entry[0]))


def topk_of(patterns: Patterns, k: int) -> Truth:
    """Level by level: only sets that are now among the first k are extended, by items of higher rank.

    A child never precedes its parent in canonical order, so nothing else can enter.
    """
    single = patterns.children([0])[0] if patterns.n else np.zeros(0, dtype=np.int64)
    best = sorted(((1 << r, int(n)) for r, n in enumerate(single) if n > 0), key=_order)[:k]
    level = [m for m, _ in best]
    while level:
        floor = best[-1][1] if len(best) == k else 1
        grown: list[tuple[int, int]] = []
        for s, counts in zip(level, patterns.children(level), strict=True):
            grown += [(s | 1 << r, int(counts[r])) for r in range(s.bit_length(), patterns.n) if counts[r] >= floor and counts[r] > 0]
        best = sorted(best + grown, key=_order)[:k]
        fresh = {m for m, _ in grown}
        level = [m for m, _ in best if m in fresh]
    return Truth(best, patterns.items, best[k - 1][1] if len(best) >= k else 0)


def exact_topk(tx: DataFrame, k: int, supports: DataFrame | None = None, gather: int = GATHER) -> Truth:
    """True result of (tid, items). Two passes: item counts, then patterns over at most k items."""
    items = [x for x, _ in top_items(item_supports(tx) if supports is None else supports, k)]
    patterns = Patterns(pattern_table(tx, items), items, gather)
    try:
        return topk_of(patterns, k)
    finally:
        patterns.release()


def _branch_and_bound(m_max: int) -> Callable[[np.ndarray, np.ndarray, int, list[int]], list[int]]:
    """Search for the best supports below a set, as a function that tasks can run without this package."""

    def gram(table: np.ndarray, cnt: np.ndarray) -> np.ndarray:
        """Supports of all pairs of columns, block by block, for a product needs them as numbers."""
        out = np.zeros((table.shape[1], table.shape[1]))
        for x in range(0, len(table), 1 << 14):
            some = table[x : x + (1 << 14)].astype(np.float64)
            out += (some * cnt[x : x + (1 << 14), None]).T @ some
        return np.rint(out).astype(np.int64)

    def open_need(counts: np.ndarray, size: int, best: list[int]) -> int | None:
        """The best known that must be beaten below a set whose extensions have these supports; None: nothing can be."""
        falling = -np.sort(-counts)
        open_ = [best[i - 1] for i in range(size + 2, m_max + 1) if i - size <= len(falling) and falling[i - size - 1] > best[i - 1]]
        return min(open_) if open_ else None

    def search(table: np.ndarray, cnt: np.ndarray, size: int, best: list[int]) -> list[int]:
        """Raises `best` by all sets that add to a set of `size` items: table has its patterns, a column for each item that may follow."""
        counts = np.zeros(table.shape[1])
        for x in range(0, len(table), 1 << 14):
            counts += cnt[x : x + (1 << 14)] @ table[x : x + (1 << 14)]
        counts = np.rint(counts).astype(np.int64)
        if size >= m_max or not len(counts):
            return best
        best[size] = max(best[size], int(counts.max()))
        need = open_need(counts, size, best)
        if need is None:
            return best
        keep = counts > need
        table = table[:, keep]
        pairs = np.triu(gram(table, cnt), 1)
        best[size + 1] = max(best[size + 1], int(pairs.max(initial=0)))
        if size + 2 < m_max:
            for j in range(table.shape[1] - 1):
                need = open_need(pairs[j, j + 1 :], size + 1, best)
                if need is not None:
                    later = np.flatnonzero(pairs[j, j + 1 :] > need) + j + 1
                    rows = np.flatnonzero(table[:, j])
                    search(table[np.ix_(rows, later)], cnt[rows], size + 1, best)
        return best

    return search


def best_by_size(patterns: Patterns, m_max: int, floor: int | list[int] = 0) -> list[int]:
    """y[i - 1]: best support of an itemset of i items, or the floor (of each size) where none is above it. Exact.

    One depth-first branch and bound serves all sizes. Sets grow by items of higher rank, the most frequent
    first. The best support of size i below a set is at most the support that its (i - size)-th best
    extension has, so a set is given up once that beats the best known for no size. A set hands its own patterns
    and the items that can still matter on to the sets below it, and one product counts all pairs of extensions.
    """
    best = list(floor) if isinstance(floor, list) else [floor] * m_max
    if not m_max or not patterns.n:
        return best
    if patterns.bits is not None:
        return _branch_and_bound(m_max)(patterns.bits, patterns.cnt, 0, best)
    return _best_in_tasks(patterns, m_max, best)


def _best_in_tasks(patterns: Patterns, m_max: int, best: list[int]) -> list[int]:
    """The same where there are too many patterns for the driver: those of the sets that start with one item meet in one task.

    Only what follows the item travels, equal rests as one row. A first item whose support beats no known best of two or more items stays out.
    """
    single = patterns.children([0])[0]
    best[0] = max(best[0], int(single.max()))
    if m_max < 2:
        return best
    n, width, word, need, search = patterns.n, n_words(patterns.n), WORD, min(best[1:]), _branch_and_bound(m_max)
    starts = [r for r in range(n - 1) if single[r] > need]
    if not starts:
        return best

    def rest(r: int) -> Column:
        later = words((1 << n) - (1 << (r + 1)), width)
        return F.array(*[F.col("mask")[k].bitwiseAND(F.lit(w).cast("bigint")) for k, w in enumerate(later)])

    parts = F.array_compact(F.array(*[F.when(has_bit(F.col("mask"), r), F.struct(F.lit(r).alias("r"), rest(r).alias("rest"))) for r in starts]))
    dealt = patterns.df.select("cnt", F.explode(parts).alias("p")).groupBy("p.r", "p.rest").agg(F.sum("cnt").alias("cnt"))

    def below(group: pa.Table) -> pa.Table:
        r = group.column("r")[0].as_py()
        flat = np.asarray(group.column("rest").combine_chunks().flatten(), dtype=np.int64).reshape(-1, width)
        table = np.zeros((len(flat), n - r - 1), dtype=bool)
        for x in range(r + 1, n):
            table[:, x - r - 1] = (flat[:, x // word] >> (x % word)) & 1
        found = search(table, np.asarray(group.column("cnt"), dtype=np.float64), 1, list(best))
        return pa.table({"size": pa.array(range(1, m_max + 1), pa.int32()), "n": pa.array(found, pa.int64())})

    patterns.jobs += 1
    rows = dealt.groupBy("r").applyInArrow(below, "size int, n long").groupBy("size").agg(F.max("n").alias("n")).collect()
    for row in rows:
        best[row["size"] - 1] = max(best[row["size"] - 1], row["n"])
    return best


#: Most frequent items whose best supports are known first: at most 2**16 patterns. With NARROW items or fewer, one pass over all is cheaper.
HEAD, NARROW = 16, 2 * WORD

#: Items above which pairs are counted first, so that only items of a frequent pair get a bit.
WIDE = 1024


def best_supports(tx: DataFrame, supports: DataFrame, m_max: int, floor: int = 0, gather: int = GATHER) -> list[int]:
    """`best_by_size` of (tid, items) over every item, given the item supports.

    The HEAD most frequent items give supports to beat. An itemset that beats one has only items, and pairs, above
    it, so most often few items are left. Where very many are, pairs are counted by an aggregate first;
    transactions have a bounded length here. All ways are exact.
    """

    def over(items: list[str], floors: list[int]) -> list[int]:
        patterns = Patterns(pattern_table(tx, items), items, gather)
        try:
            return best_by_size(patterns, m_max, floors)
        finally:
            patterns.release()

    likely = supports.filter(F.col("n") > floor)
    head = top_items(likely, HEAD)
    y = [max(floor, head[0][1] if head else 0)] + [floor] * (m_max - 1)
    if m_max < 2 or not head:
        return y[:m_max]
    few = top_items(likely, NARROW + 1)
    if len(few) <= NARROW:
        return over([x for x, _ in few], y)
    y = over([x for x, _ in head], y)
    likely = supports.filter(F.col("n") > min(y[1:]))
    n_likely = likely.limit(WIDE + 1).count()
    if n_likely <= len(head):
        return y
    if n_likely > WIDE:
        rows = tx.select("tid", F.explode("items").alias("item")).join(likely.select("item"), "item", "left_semi").groupBy("tid").agg(F.array_sort(F.collect_set("item")).alias("items"))
        pair = F.expr("explode(flatten(transform(items, x -> transform(filter(items, z -> z > x), z -> named_struct('a', x, 'b', z)))))")
        pairs = rows.select(pair.alias("p")).groupBy("p.a", "p.b").agg(F.count("*").alias("n")).persist(StorageLevel.MEMORY_AND_DISK)
        try:
            y[1] = max(y[1], pairs.agg(F.max("n")).first()[0] or 0)
            if m_max == 2:
                return y
            frequent = pairs.filter(F.col("n") > min(y[2:]))
            likely = likely.join(frequent.select(F.col("a").alias("item")).union(frequent.select(F.col("b").alias("item"))).distinct(), "item", "left_semi")
            items = [r["item"] for r in likely.orderBy(F.desc("n"), F.asc("item")).collect()]
        finally:
            pairs.unpersist()
    else:
        items = [r["item"] for r in likely.orderBy(F.desc("n"), F.asc("item")).collect()]
    return over(items, y) if items else y


def workload_profile(tx: DataFrame) -> DataFrame:
    """One row: transactions, distinct items, longest, mean length, 85 percent length."""
    sizes = tx.select(F.size("items").alias("n"))
    lengths = sizes.agg(F.count("*").alias("transactions"), F.max("n").cast("long").alias("longest"), F.avg("n").alias("mean_length"), F.percentile("n", 0.85).alias("p85"))
    return lengths.join(tx.select(F.explode("items").alias("item")).agg(F.count_distinct("item").alias("items")), F.lit(True))

