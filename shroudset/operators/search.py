"""Search for maximal frequent itemsets; their subsets become candidates at no cost."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

from shroudset.functions.masks import bits, subsets
from shroudset.functions.noise import gumbel, laplace, uniform
from shroudset.operators.patterns import Patterns


@dataclass
class Found:
    """bases: maximal sets; candidates: closed under subsets; counters of the search."""

    bases: list[int] = field(default_factory=list)
    candidates: set[int] = field(default_factory=set)
    visited: int = 0
    asked: int = 0
    branch: str = ""


class Supports:
    """Extension supports by set, with all pairs fetched in one job when support needs jobs."""

    def __init__(self, patterns: Patterns) -> None:
        self.patterns, self.known = patterns, {}
        if patterns.bits is None:
            singles = [1 << r for r in range(patterns.n)]
            self.known = dict(zip([0, *singles], patterns.children([0, *singles]), strict=True))

    def of(self, s: int, nearby: list[int] = ()) -> np.ndarray:
        if s not in self.known:
            wanted = [s] if self.patterns.bits is not None else [s, *(x for x in nearby if x not in self.known and x != s)]
            self.known.update(zip(wanted, self.patterns.children(wanted), strict=True))
        return self.known[s]


def maximal_search(patterns: Patterns, m: int, select: object, use_known: bool = True) -> Found:
    """Grows sets one item at a time, depth first.

    A set grows by an item that leads to a known candidate without any test (use_known=False tests those
    too), else by what `select` answers; its answer None ends the set. Every growth puts all subsets of
    the grown set among the candidates, takes the item from this set's own extensions for good, and goes
    on with the grown set unless it has m items. A set that ends and lies in no base becomes one.
    """
    n = patterns.n
    found = Found(candidates={1 << r for r in range(n)}, branch="search")
    supports = Supports(patterns)

    def add_base(s: int) -> None:
        if s and not any(b & s == s for b in found.bases):
            found.bases.append(s)

    stack: list[list[int]] = [[0, (1 << n) - 1]]
    while stack:
        s, open_ = stack[-1]
        pick = None
        ranks = bits(open_)
        if ranks:
            if not s or use_known:
                pick = next((r for r in ranks if s | 1 << r in found.candidates), None)
            if pick is None:
                found.asked += 1
                nearby = [s | 1 << r for r in ranks[:8]]
                pick = select.select(ranks, supports.of(s, nearby)[ranks], s)
        if pick is None:
            add_base(s)
            stack.pop()
            continue
        grown = s | 1 << pick
        found.candidates.update(subsets(grown))
        stack[-1][1] = open_ & ~(1 << pick)
        found.visited += 1
        if grown.bit_count() >= m:
            add_base(grown)
        else:
            stack.append([grown, stack[-1][1]])
    return found


def singletons(n: int) -> Found:
    """Largest size 1: there is nothing to search."""
    return Found([1 << r for r in range(n)], {1 << r for r in range(n)}, branch="singletons")


def pair_table(patterns: Patterns) -> list[tuple[int, int]]:
    """(pair, support) of all pairs of items."""
    rows = patterns.children([1 << r for r in range(patterns.n)])
    return [(1 << a | 1 << b, int(rows[a][b])) for a in range(patterns.n) for b in range(a + 1, patterns.n)]


def pair_search(patterns: Patterns, k: int, length: int, eps: float, seed: object, noise: str = "laplace") -> Found:
    """Largest size 2: k minus the number of items pairs are chosen directly.

    By noisy supports if a transaction of `length` items changes fewer pairs than are wanted, else by
    draws without replacement. Bases are the pairs and the items that no pair has.
    """
    n = patterns.n
    pairs = pair_table(patterns)
    wanted = min(max(k - n, 0), len(pairs))
    changes = length * (length - 1) // 2
    found = singletons(n)
    if not wanted:
        return found
    by_noise = changes < k - n

    def race(pair: int, support: int) -> float:
        if noise == "off":
            return float(support)
        u = uniform(seed, "pairs", *bits(pair))
        return support + laplace(u, changes / eps) if by_noise else (eps / wanted) * support + gumbel(u)

    chosen = [p for p, _ in sorted(pairs, key=lambda e: (-race(*e), bits(e[0])))[:wanted]]
    covered = 0
    for p in chosen:
        covered |= p
    found.candidates.update(chosen)
    found.bases = chosen + [1 << r for r in range(n) if not covered >> r & 1]
    found.branch = "pairs_by_laplace" if by_noise else "pairs_by_draws"
    return found
