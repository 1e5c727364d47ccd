"""Earlier approaches that the miner is compared with."""

from __future__ import annotations

from math import comb, sqrt

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from shroudset.functions.masks import bits, subsets
from shroudset.functions.noise import laplace, uniform, uniform_column
from shroudset.operators.budget import Ledger, size_bound
from shroudset.operators.exact import item_supports
from shroudset.operators.filtering import Estimate, combine_bases, select_topk
from shroudset.operators.mechanisms import exp_mech_topc
from shroudset.operators.mechanisms import laplace as laplace_rows
from shroudset.operators.patterns import Patterns, pattern_table
from shroudset.operators.preprocess import Randomness, choose_count, choose_length, truncate
from shroudset.operators.search import Found, pair_table
from shroudset.plans.pipeline import MinerConfig, MinerResult, Prepared, release

#: Fixed-size enumeration refuses more outcomes than this.
MAX_OUTCOMES = 2_000_000

#: Sets of one level that a level-wise search extends, those of largest noisy support: a public number above any k
#: in use. A set that is not among them is not in the k best itself, and a larger one is less frequent still.
WIDEST = 400

#: With fewer frequent items than this the clique baseline has one basis of all of them. Fixed value.
FEW_ITEMS = 12


def all_sets(tx: DataFrame, universe: DataFrame, size: int) -> DataFrame:
    """(itemset, n): every set of `size` (1 or 2) universe items with its support, 0 included."""
    if size == 1:
        return item_supports(tx, universe).select(F.col("item").alias("itemset"), "n")
    n_items = universe.distinct().count()
    if size != 2 or comb(n_items, 2) > MAX_OUTCOMES:
        raise ValueError(f"sets of {size} items over {n_items} items are not enumerated")
    items = universe.select("item").distinct()
    a, b = items.select(F.col("item").alias("a")), items.select(F.col("item").alias("b"))
    every = F.broadcast(a).join(b, F.col("a") < F.col("b"))  # bounded by MAX_OUTCOMES
    rows = tx.select("tid", F.explode("items").alias("item"))
    pair = rows.alias("x").join(rows.alias("y"), (F.col("x.tid") == F.col("y.tid")) & (F.col("x.item") < F.col("y.item")))
    counts = pair.groupBy(F.col("x.item").alias("a"), F.col("y.item").alias("b")).agg(F.count("*").alias("n"))
    return every.join(counts, ["a", "b"], "left").select(F.concat_ws("|", "a", "b").alias("itemset"), F.coalesce("n", F.lit(0)).alias("n"))


def direct_laplace(tx: DataFrame, universe: DataFrame, k: int, size: int, eps: float, length: int, rnd: Randomness) -> DataFrame:
    """(itemset, noisy): noise on every set of one size, the k largest. Transactions hold at most `length` items."""
    noisy = laplace_rows(all_sets(tx, universe, size), "n", comb(length, size), eps, ["itemset"], rnd.seed, "direct", noise=rnd.noise, secret=rnd.secret)
    return noisy.orderBy(F.desc("noisy"), F.asc("itemset")).limit(k).select("itemset", F.round("noisy", 6).alias("noisy"))


def direct_exponential(tx: DataFrame, universe: DataFrame, k: int, size: int, eps: float, rnd: Randomness) -> DataFrame:
    """(itemset): k draws without replacement among all sets of one size."""
    return exp_mech_topc(all_sets(tx, universe, size), "n", k, 1, eps, ["itemset"], rnd.seed, one_directional=True, name="direct", noise=rnd.mode, secret=rnd.secret).select("itemset")


def _noise(rnd: Randomness, scale: float, *labels: object) -> float:
    return 0.0 if rnd.noise == "off" else laplace(uniform(rnd.seed, *labels), scale)


def _joined(level: list[int], known: set[int]) -> list[int]:
    """Sets one item larger of which all subsets one item smaller are in the level."""
    out = []
    by_head: dict[int, list[int]] = {}
    for s in level:
        by_head.setdefault(s & ~(1 << (s.bit_length() - 1)), []).append(s.bit_length() - 1)
    for head, tails in by_head.items():
        for i, a in enumerate(sorted(tails)):
            for b in sorted(tails)[i + 1 :]:
                s = head | 1 << a | 1 << b
                if all(s & ~(1 << r) in known for r in bits(s)):
                    out.append(s)
    return out


def _widest(found: dict[int, float], tau: float) -> list[int]:
    """Sets of a level that go on: by noisy supports alone, so that the choice costs no budget."""
    return sorted((s for s, v in found.items() if v >= tau), key=lambda s: (-found[s], bits(s)))[:WIDEST]


def _result(k: int, scored: dict[int, float], items: list[str], ledger: Ledger, **trace: object) -> MinerResult:
    return MinerResult(k, select_topk([Estimate(s, v, 0.0) for s, v in scored.items()], k), items, ledger, trace)


def truncated_levelwise(base: Prepared, k: int, eps: float, seed: object = 0, noise: str = "laplace") -> MinerResult:
    """Levels of candidates with noisy supports on truncated transactions; a noisy threshold prunes them.

    Equal budget for every level, for the threshold and for the truncation length. A transaction of l
    items changes at most C(l, i) supports of level i. Of the sets above the threshold the WIDEST
    with the largest noisy supports are extended, and all sets that these join to are counted.
    """
    rnd, ledger, levels = Randomness(seed, noise), Ledger(eps), size_bound(k)
    share = eps / (levels + 2)
    length = int(choose_length(base.tx.df, ledger.spend("length", share, "geometric"), 4096, rnd).first()["l"])
    tau = base.truth(k).tau + _noise(rnd, 1 / ledger.spend("threshold", share, "laplace"), "lw-threshold")
    cut = truncate(base.tx.df, length, seed).persist()
    short = item_supports(cut, base.tx.universe)
    noisy = laplace_rows(short, "n", length, ledger.spend("level 1", share, "laplace", length), ["item"], seed, "lw", noise=noise)
    first = [(r["item"], r["noisy"]) for r in noisy.filter(F.col("noisy") >= tau).orderBy(F.desc("noisy"), "item").limit(WIDEST).collect()]
    items = [x for x, _ in first]
    scored = {1 << r: v for r, (_, v) in enumerate(first)}
    patterns = Patterns(pattern_table(cut, items), items)
    level = list(scored)
    for i in range(2, levels + 1):
        wanted = _joined(level, set(scored))
        changes = min(comb(length, i), max(1, len(wanted)))
        eps_i = ledger.spend(f"level {i}", share, "laplace", changes)
        found = {s: n + _noise(rnd, changes / eps_i, "lw", s) for s, n in zip(wanted, patterns.supports(wanted), strict=True)}
        level = _widest(found, tau)
        scored |= {s: found[s] for s in level}
        if not level:
            break
    patterns.release()
    cut.unpersist()
    return _result(k, scored, items, ledger, length=length, candidates=len(scored))


def maximal_cliques(n: int, edges: list[int]) -> list[int]:
    """Maximal cliques of a graph on n nodes; edges are masks of two nodes. Isolated nodes are cliques."""
    near = [0] * n
    for e in edges:
        a, b = bits(e)
        near[a] |= 1 << b
        near[b] |= 1 << a
    out: list[int] = []
    stack = [(0, (1 << n) - 1, 0)]
    while stack:
        clique, open_, closed = stack.pop()
        if not open_:
            if not closed and clique:
                out.append(clique)
            continue
        pivot = max(bits(open_ | closed), key=lambda v: (near[v] & open_).bit_count())
        for v in bits(open_ & ~near[pivot]):
            stack.append((clique | 1 << v, open_ & near[v], closed & near[v]))
            open_ &= ~(1 << v)
            closed |= 1 << v
    return out


def clique_parts(ranks: list[int], most: int) -> list[int]:
    """Masks of at most `most` of the ranks, such that every two ranks are in one: any two halves of a part."""
    if len(ranks) <= most:
        return [sum(1 << x for x in ranks)]
    half = max(1, most // 2)
    blocks = [sum(1 << x for x in ranks[at : at + half]) for at in range(0, len(ranks), half)]
    return [a | b for k, a in enumerate(blocks) for b in blocks[k + 1 :]]


def clique_basis(base: Prepared, k: int, eps: float, seed: object = 0, noise: str = "laplace", cfg: MinerConfig | None = None) -> MinerResult:
    """Frequent items and pairs by draws, cliques of their graph as bases, every subset a candidate.

    Budget: a tenth for the number of items, four tenths for items and pairs in proportion to their
    numbers, half for the release. The number of pairs is r / sqrt(max(1, r / items)) with r = 1.1 k - items.
    With fewer than FEW_ITEMS items there are no pairs and one basis. Cliques of more than the largest
    basis are cut into parts that together have every pair.
    """
    cfg = cfg or MinerConfig(noise=noise)
    rnd, ledger = Randomness(seed, noise), Ledger(eps)
    tx, tau = base.tx, float(base.truth(k).tau)
    k1 = max(1, int(choose_count(base.supports, tau, ledger.spend("count", 0.1 * eps, "exponential"), Randomness(f"{seed}-cb", noise), k).first()["lam"]))
    r = max(0.0, 1.1 * k - k1)
    k2 = 0 if k1 < FEW_ITEMS else max(0, min(int(r / sqrt(max(1.0, r / k1)) + 0.5), comb(k1, 2)))
    pool = 0.4 * eps
    chosen = exp_mech_topc(base.supports, "n", k1, 1, ledger.spend("items", pool * k1 / (k1 + k2), "exponential"), ["item"], f"{seed}-cb", one_directional=True, name="items", noise=rnd.mode)
    items = [x["item"] for x in chosen.collect()]
    patterns = Patterns(pattern_table(tx.df, items), items, cfg.gather)
    if k1 < FEW_ITEMS:
        found = Found([(1 << len(items)) - 1], set(subsets((1 << len(items)) - 1)), branch="one basis")
        small = [s for s in found.candidates if s.bit_count() <= 2]
        bases = found.bases
    else:
        eps2 = ledger.spend("pairs", pool * k2 / (k1 + k2), "exponential") if k2 else 0.0
        table = pair_table(patterns)
        score = {s: (n if noise == "off" else eps2 / max(k2, 1) * n - np.log(-np.log(uniform(seed, "cb-pairs", s)))) for s, n in table}
        pairs = sorted(score, key=lambda s: (-score[s], bits(s)))[:k2]
        cliques: list[int] = []
        for c in maximal_cliques(len(items), pairs):
            b = bits(c)
            cliques += clique_parts(b, cfg.max_basis)
        small = [1 << x for x in range(len(items))] + pairs
        bases = combine_bases(cliques, small, len(items), cfg.max_basis)
        every: set[int] = set()
        for b in bases:
            every.update(subsets(b))
        found = Found(bases, every, branch="cliques")
    left = eps - ledger.spent
    eps3 = ledger.spend("release", left, "laplace", len(bases))
    from dataclasses import replace

    top, n_bases, _ = release(None, patterns, found, k, eps3, Randomness(f"{seed}-cb", noise), replace(cfg, merge=False))
    patterns.release()
    return MinerResult(k, top, items, ledger, {"items": k1, "pairs": k2, "candidates": len(found.candidates), "bases": n_bases, "branch": found.branch})


def sample_pruned(base: Prepared, k: int, eps: float, seed: object = 0, noise: str = "laplace", levels: int | None = None) -> MinerResult:
    """Level-wise search in which a disjoint sample for each level prunes before noise is added on all data.

    Records fall into samples by a keyed hash, so samples compose in parallel. Sample supports are scaled
    up and noisy, the threshold is relaxed by one standard deviation of that noise; what survives is
    counted on all truncated transactions with direct noise, and dropped below the noisy threshold.
    Budget: a tenth each for length and threshold, then half for samples and half for full counts. Of the
    sets above the threshold the WIDEST with the largest noisy supports are extended, and all sets that these
    join to are tested.
    """
    levels = levels or size_bound(k)
    rnd, ledger = Randomness(seed, noise), Ledger(eps)
    length = int(choose_length(base.tx.df, ledger.spend("length", 0.1 * eps, "geometric"), 4096, Randomness(f"{seed}-sp", noise)).first()["l"])
    tau = base.truth(k).tau + _noise(rnd, 1 / ledger.spend("threshold", 0.1 * eps, "laplace"), "sp-threshold")
    eps_s = ledger.parallel("samples", [0.4 * eps] * levels, "laplace")
    eps_f = 0.4 * eps / levels
    cut = truncate(base.tx.df, length, seed).persist()
    sample_of = F.floor(uniform_column(seed, "sp-sample", F.col("tid")) * levels).cast("int")
    universe = base.tx.universe.select("item").distinct()
    noisy = laplace_rows(item_supports(cut.filter(sample_of == 0), universe), "n", length, eps_s, ["item"], seed, "sp-sample-1", noise=noise)
    relax = tau - (0 if noise == "off" else sqrt(2) * length / eps_s * levels)
    supports = noisy.filter(F.col("noisy") * levels >= relax).select("item")  # full counts decide which go on
    eps_1 = ledger.spend("level 1", eps_f, "laplace", length)
    full = laplace_rows(item_supports(cut, universe).join(supports, "item", "left_semi"), "n", length, eps_1, ["item"], seed, "sp-full-1", noise=noise)
    first = [(r["item"], r["noisy"]) for r in full.filter(F.col("noisy") >= tau).orderBy(F.desc("noisy"), "item").limit(WIDEST).collect()]
    items = [x for x, _ in first]
    scored = {1 << r: v for r, (_, v) in enumerate(first)}
    everything = Patterns(pattern_table(cut, items), items)
    level = list(scored)
    for i in range(2, levels + 1):
        wanted = _joined(level, set(scored))
        if not wanted:
            break
        part = Patterns(pattern_table(cut.filter(sample_of == i - 1), items), items)
        changes = min(comb(length, i), len(wanted))
        relax = tau - (0 if noise == "off" else sqrt(2) * changes / eps_s * levels)
        kept = [s for s, n in zip(wanted, part.supports(wanted), strict=True) if (n + _noise(rnd, changes / eps_s, "sp-sample", s)) * levels >= relax]
        part.release()
        changes = min(comb(length, i), max(1, len(kept)))
        eps_i = ledger.spend(f"level {i}", eps_f, "laplace", changes)
        found = {s: n + _noise(rnd, changes / eps_i, "sp-full", s) for s, n in zip(kept, everything.supports(kept), strict=True)}
        level = _widest(found, tau)
        scored |= {s: found[s] for s in level}
        if not level:
            break
    everything.release()
    cut.unpersist()
    return _result(k, scored, items, ledger, length=length, candidates=len(scored))

