import math
import random
from itertools import combinations

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from shroudset.functions.masks import bits, from_words, n_words, register_table_functions, subsets, words
from shroudset.functions.noise import gumbel, laplace, uniform
from shroudset.operators import audit, baselines, exact, filtering, metrics, preprocess, search
from shroudset.operators.budget import Ledger, OverBudget, estimate_extensions, sensitivity, size_bound, split_budget
from shroudset.operators.patterns import Patterns, pattern_table
from shroudset.operators.preprocess import Randomness
from shroudset.operators.selection import Draws, SequenceMechanism, selector
from shroudset.plans.pipeline import MinerConfig, mine_topk, prepare, release, sql_release
from shroudset.plans.queries import TOY, toy
from shroudset.sources.tables import Transactions, from_arrays, from_delimited, from_rows, read_table, save_release, session_transactions
from shroudset.sources.workloads import workload

OFF = Draws(0, "off")


def frame(spark, sets):
    return spark.createDataFrame([(str(k), list(s)) for k, s in enumerate(sets)], "tid string, items array<string>")


def over(spark, sets, items, **more):
    return Patterns(pattern_table(from_arrays(frame(spark, sets)).df, items), items, **more)


def brute(sets, k):
    """The k most frequent itemsets in canonical order, by enumeration."""
    sets = [frozenset(s) for s in sets]
    single = {x: sum(x in s for s in sets) for x in set().union(*sets)}
    ranked = sorted(single, key=lambda x: (-single[x], x))
    rank = {x: r for r, x in enumerate(ranked)}
    counts = {}
    for s in sets:
        for i in range(1, len(s) + 1):
            for c in combinations(sorted(s, key=rank.get), i):
                counts[c] = counts.get(c, 0) + 1
    order = sorted(counts, key=lambda c: (-counts[c], len(c), [rank[x] for x in c]))
    return [(frozenset(c), counts[c]) for c in order[:k]]


def test_toy_statistics(spark):
    tx = toy(spark)
    truth = exact.exact_topk(tx.df, 9)
    assert (truth.tau, truth.union_size, truth.longest) == (5, 4, 3)
    p = Patterns(pattern_table(tx.df, ["1", "2", "3", "4"]), ["1", "2", "3", "4"])
    assert exact.best_by_size(p, 3) == [12, 7, 5]
    assert [r["n"] for r in preprocess.length_histogram(tx.df, 3).orderBy("len").collect()] == [2, 8, 6]
    assert preprocess.choose_length(tx.df, 1.0, 3, Randomness(0, "off")).first()["l"] == 3


def test_toy_search(spark):
    p = over(spark, TOY, ["1", "2", "3", "4"])
    mechanism = SequenceMechanism(5, 0, 0, 0, OFF)
    found = search.maximal_search(p, 4, mechanism)
    name = lambda m: "".join(p.names(m))
    assert {name(b) for b in found.bases} == {"12", "234"}
    assert {name(c) for c in found.candidates} == {"1", "2", "3", "4", "12", "23", "24", "34", "234"}
    assert mechanism.account.paid == 3
    merged = filtering.combine_bases(found.bases, sorted(found.candidates), 4)
    assert [name(b) for b in merged] == ["1234"]


def test_toy_bins_and_estimates(spark):
    p = over(spark, TOY, ["1", "2", "3", "4"])
    bases = [0b0011, 0b1110]
    cells = {(r["basis"], r["bin"]): r["n"] for r in filtering.basis_bins(p.df, bases, 4).collect()}
    assert [cells[0, b] for b in (1, 2, 3)] == [4, 5, 7]
    assert [cells[1, b] for b in range(1, 8)] == [6, 1, 1, 1, 0, 0, 5]
    sets = sorted({s for b in bases for s in subsets(b)})
    got = filtering.estimates({k: float(v) for k, v in cells.items()}, bases, sets, 2, 1.0)
    assert {e.mask: e.support for e in got} == {s: float(n) for s, n in zip(sets, p.supports(sets), strict=True)}
    two = next(e for e in got if e.mask == 0b0010)
    assert two.variance == pytest.approx(2 * 4 * (4 / 3))


@pytest.mark.parametrize("seed", range(4))
def test_exact_topk_is_brute_force(spark, seed):
    rng = random.Random(seed)
    sets = [[str(x) for x in range(9) if rng.random() < 0.15 + 0.06 * x] or ["0"] for _ in range(40)]
    for k in (1, 7, 30, 5000):
        truth = exact.exact_topk(from_arrays(frame(spark, sets)).df, k)
        want = brute(sets, k)
        assert [(frozenset(truth.items[r] for r in bits(m)), n) for m, n in truth.sets] == want
        assert truth.tau == (want[-1][1] if len(want) >= k else 0)


@pytest.mark.parametrize("seed", range(3))
def test_search_without_noise_finds_all_frequent_sets(spark, seed):
    rng = random.Random(seed)
    items = [str(x) for x in range(7)]
    sets = [[x for x in items if rng.random() < 0.6] or ["0"] for _ in range(60)]
    p = over(spark, sets, items)
    for m, tau in ((3, 18), (7, 14), (4, 25)):
        found = search.maximal_search(p, m, SequenceMechanism(tau, 0, 0, 0, OFF))
        every = {s: n for s, n in zip(range(1, 128), p.supports(list(range(1, 128))), strict=True)}
        frequent = {s for s, n in every.items() if n >= tau and s.bit_count() <= m}
        assert found.candidates == frequent | {1 << r for r in range(7)}
        wanted = {s for s in found.candidates if s.bit_count() == m or not any(s != t and s & t == s for t in found.candidates)}
        assert set(found.bases) == wanted


def test_distributed_supports_are_the_gathered_ones(spark, small):
    tx = workload(spark, small, "doc_words")
    items = [x for x, _ in exact.top_items(exact.item_supports(tx.df), 70)]
    a, b = Patterns(pattern_table(tx.df, items), items), Patterns(pattern_table(tx.df, items), items, gather=0)
    assert b.bits is None
    sets = [0, 1, 0b111, 1 << 69, (1 << 69) | (1 << 62) | (1 << 63) | 1]
    for x, y in zip(a.children(sets), b.children(sets), strict=True):
        np.testing.assert_array_equal(x, y)
    np.testing.assert_array_equal(a.supports(sets[1:]), b.supports(sets[1:]))
    assert exact.topk_of(a, 60).sets == exact.topk_of(b, 60).sets
    one, two = (search.maximal_search(p, 4, SequenceMechanism(40, 1.0, 3.0, 20, Draws(3, "laplace"))) for p in (a, b))
    assert one == two


def test_masks():
    for n in (1, 63, 64, 126, 127):
        m = (1 << n) - 1
        assert from_words(words(m, n_words(n))) == m
    assert n_words(63) == 1 and n_words(64) == 2
    assert sorted(subsets(0b101)) == [1, 4, 5]


@given(st.lists(st.integers(1, 255), min_size=1, max_size=6, unique=True))
@settings(max_examples=60, deadline=None)
def test_merging_lowers_error_and_covers(bases):
    sets = sorted({s for b in bases for s in subsets(b)})
    rows = filtering.as_rows(sets, 8)
    merged = filtering.combine_bases(bases, sets, 8)
    before, after = (sum(filtering.precision(b, rows) for b in x) for x in (bases, merged))
    assert (after > 0).all()
    assert filtering.objective(after, len(merged)) <= filtering.objective(before, len(bases)) * (1 + 1e-9)


@given(st.lists(st.integers(0, 127), min_size=3, max_size=30), st.integers(1, 6))
@settings(max_examples=40, deadline=None)
def test_search_invariants(rows, limit):
    class Local:
        n, bits = 7, True

        def children(self, sets):
            return [np.asarray([sum((t & (s | 1 << r)) == (s | 1 << r) for t in rows) for r in range(7)]) for s in sets]

    mechanism = SequenceMechanism(3, 1.0, 2.0, limit, Draws(limit, "laplace"))
    found = search.maximal_search(Local(), 4, mechanism)
    assert mechanism.account.paid <= limit
    assert mechanism.account.spent == pytest.approx(mechanism.account.paid * 2.0 / limit)
    assert all(t in found.candidates for s in found.candidates for t in subsets(s))
    assert all(b.bit_count() <= 4 for b in found.bases)
    assert not any(a != b and a & b == a for a in found.bases for b in found.bases)
    assert all(any(s & b == s for b in found.bases) for s in found.candidates)


def test_budget():
    shares = split_budget(2.0)
    assert sum(shares.values()) == pytest.approx(2.0)
    assert shares["threshold"] == pytest.approx(1.0 / 8) and shares["selection"] == pytest.approx(3.0 / 8)
    ledger = Ledger(1.0)
    ledger.spend("a", 0.6, "laplace")
    ledger.parallel("b", [0.4, 0.3], "laplace")
    with pytest.raises(OverBudget):
        ledger.spend("c", 0.1, "laplace")
    assert (size_bound(50), size_bound(100), size_bound(150), size_bound(1)) == (5, 6, 7, 1)
    assert [estimate_extensions(50, m) for m in range(1, 6)] == [0, 49, 33, 24, 15]
    assert [estimate_extensions(150, m) for m in range(2, 8)] == [149, 103, 78, 61, 42, 17]


def test_sensitivities_by_removal(spark):
    """Every one-transaction change of the toy stays within the stated sensitivities."""
    full = [frozenset(s) for s in TOY]
    items = sorted(set().union(*full))
    every = [frozenset(c) for i in range(1, 5) for c in combinations(items, i)]

    def stats(rows):
        supports = {s: sum(s <= t for t in rows) for s in every}
        top = sorted(supports.values(), reverse=True)
        return supports, top[8], [max(n for s, n in supports.items() if len(s) == i) for i in (1, 2, 3)], sorted((supports[frozenset([x])] for x in items), reverse=True)

    base = stats(full)
    for k in range(len(full)):
        other = stats(full[:k] + full[k + 1 :])
        diffs = [base[0][s] - other[0][s] for s in every]
        assert set(diffs) <= {0, 1}
        assert 0 <= base[1] - other[1] <= sensitivity("threshold")
        assert all(0 <= a - b <= 1 for a, b in zip(base[2], other[2], strict=True))
        assert all(0 <= a - b <= 1 for a, b in zip(base[3], other[3], strict=True))
        assert sum(base[0][s] - other[0][s] for s in every if len(s) == 1) <= sensitivity("singletons", length=3)
        assert sum(base[0][s] - other[0][s] for s in every if len(s) == 2) <= sensitivity("pairs", length=3)


def test_noise_moments():
    u = [uniform(3, "m", k) for k in range(20000)]
    x = [laplace(v, 2.0) for v in u]
    assert abs(sum(x) / len(x)) < 0.1 and abs(sum(v * v for v in x) / len(x) - 8) < 0.5
    g = [gumbel(v) for v in u]
    assert abs(sum(g) / len(g) - 0.5772) < 0.05


def test_one_pass_draws_have_the_law_of_sequential_ones():
    scores, rate, n = [3.0, 2.0, 1.0, 0.0], 0.7, 6000
    law = {}
    for a, b in ((a, b) for a in range(4) for b in range(4) if a != b):
        w = np.exp(rate * np.asarray(scores))
        law[a, b] = w[a] / w.sum() * w[b] / (w.sum() - w[a])
    seen = {}
    for s in range(n):
        race = sorted(range(4), key=lambda k: -(rate * scores[k] + gumbel(uniform(s, "top", k))))
        key = tuple(race[:2])
        seen[key] = seen.get(key, 0) + 1
    chi = sum((seen.get(k, 0) - n * p) ** 2 / (n * p) for k, p in law.items())
    assert chi < 31.3  # 0.1 percent point of 11 degrees of freedom
    assert len(audit.sequential_draws(scores, 3, rate, 1)) == 3


def test_estimates_are_unbiased(spark):
    p = over(spark, TOY, ["1", "2", "3", "4"])
    bases = [0b0011, 0b1110]
    cells = {(r["basis"], r["bin"]): float(r["n"]) for r in filtering.basis_bins(p.df, bases, 4).collect()}
    runs = []
    for s in range(500):
        noisy = {k: v + laplace(uniform(s, "b", *k), 2 / 1.0) for k, v in cells.items()}
        runs.append(filtering.estimates(noisy, bases, [0b0010], 2, 1.0)[0])
    values = np.asarray([e.support for e in runs])
    assert abs(values.mean() - 12) < 4 * math.sqrt(runs[0].variance / 500)
    assert 0.7 < values.var() / runs[0].variance < 1.4


def test_sequence_mechanism_is_private():
    """Worst loss over all transcripts stays within threshold budget plus paid shares, in both directions."""
    rng = np.random.default_rng(1)
    for _ in range(12):
        calls = [[int(x) for x in rng.integers(0, 8, 2)] for _ in range(2)]
        near = [[x + int(rng.integers(0, 2)) for x in c] for c in calls]
        tau = int(rng.integers(1, 8))
        loss = audit.worst_loss(calls, near, tau, tau + int(rng.integers(0, 2)), 0.5, 0.4, 2)
        assert loss <= 0.5 + 2 * 0.4 + 1e-3


def test_negative_controls_fail():
    for calls, want in ((1, 0.248), (5, 1.241), (20, 4.964)):
        loss = audit.free_dummy_loss([5, 5], [6, 6], 6, 6, 0.4, calls, unsafe_audit=True)
        assert loss == pytest.approx(want, abs=0.01)
    hidden = audit.worst_loss([[5, 5]] * 3, [[6, 6]] * 3, 6, 6, 0.5, 0.4, 3)
    assert hidden <= 0.5 + 3 * 0.4
    assert audit.single_threshold_loss(40, 1.0, unsafe_audit=True) > 4.0
    for call in (lambda: audit.free_dummy_loss([1], [2], 1, 1, 1, 1), lambda: audit.single_threshold_loss(2, 1.0)):
        with pytest.raises(PermissionError):
            call()


@pytest.mark.parametrize("kind", ["sequence", "branches", "best_then_test", "paying_dummy"])
def test_selectors_stay_in_budget(spark, small, kind):
    tx = workload(spark, small, "doc_words")
    items = [x for x, _ in exact.top_items(exact.item_supports(tx.df), 12)]
    p = Patterns(pattern_table(tx.df, items), items)
    chosen = selector(kind, 80, 0.5, 1.5, 20, p.n, Draws(1, "laplace"))
    search.maximal_search(p, 4, chosen)
    assert chosen.account.spent <= 2.0 + 1e-9


def test_release_end_to_end(spark, small):
    base = prepare(workload(spark, small, "doc_words"))
    a, b = mine_topk(base, 20, 2.0, 5), mine_topk(base, 20, 2.0, 5)
    assert a.named() == b.named() and len(a.sets) <= 20
    assert a.ledger.spent == pytest.approx(2.0)
    assert "threshold" not in {k for k in a.trace}
    secret = mine_topk(base, 20, 2.0, 5, MinerConfig(private=True))
    assert secret.named() != a.named()
    for method in (baselines.clique_basis, baselines.sample_pruned, baselines.truncated_levelwise):
        r = method(base, 20, 2.0, 3)
        assert len(r.sets) <= 20 and r.ledger.spent <= 2.0 + 1e-9


def test_large_budget_reaches_the_exact_result(spark, medium):
    base = prepare(workload(spark, medium, "order_brands"))
    r = mine_topk(base, 50, 500.0, 2, MinerConfig(threshold_on="truncated", count_on="original"))
    truth = base.truth(50).named()
    assert metrics.f_score(set(r.named()), set(truth), 50) >= 0.7
    c = baselines.clique_basis(base, 50, 500.0, 2)
    assert metrics.f_score(set(c.named()), set(truth), 50) >= 0.7


@pytest.mark.parametrize("sets", [[], [["a"]], [["a", "b"]] * 5, [["a", "a", None, "b"]], [["a"], ["b"]]])
def test_degenerate_inputs(spark, sets):
    tx = from_arrays(frame(spark, sets), spark.createDataFrame([("a",), ("b",), ("z",)], "item string"))
    for k in (1, 3, 40):
        r = mine_topk(tx, k, 1.0, 1)
        assert len(r.sets) <= k
    assert exact.exact_topk(tx.df, 3).tau >= 0


def test_items_outside_the_universe_are_dropped(spark):
    tx = from_arrays(frame(spark, [["a", "x"], ["x"]]), spark.createDataFrame([("a",), ("b",)], "item string"))
    assert [r["items"] for r in tx.df.collect()] == [["a"]]
    assert {r["item"]: r["n"] for r in exact.item_supports(tx.df, tx.universe).collect()} == {"a": 1, "b": 0}


def test_results_do_not_depend_on_partitions(spark, small):
    tx = workload(spark, small, "doc_words")
    out = [mine_topk(Transactions(tx.df.repartition(n), tx.universe), 20, 2.0, 5).named() for n in (1, 4, 17)]
    assert out[0] == out[1] == out[2]


class Gathered(Patterns):
    """Patterns of plain sets, without Spark."""

    def __init__(self, rows, items):
        self.items, self.n = list(items), len(items)
        self.bits = np.asarray([[x in t for x in items] for t in rows], dtype=bool).reshape(len(rows), len(items))
        self.cnt = np.ones(len(rows))
        self.size, self.jobs = len(rows), 0


def best_of(rows, m_max, floor=0):
    counts = {}
    for t in rows:
        for x in t:
            counts[x] = counts.get(x, 0) + 1
    return exact.best_by_size(Gathered(rows, sorted(counts, key=lambda x: (-counts[x], x))), m_max, floor)


def brute_best(rows, m_max):
    items = sorted(set().union(*rows)) if rows else []
    return [max((sum(set(c) <= t for t in rows) for c in combinations(items, i)), default=0) for i in range(1, m_max + 1)]


def test_best_by_size_is_exact_and_moves_by_one():
    """Over random data and random one-record changes, also of flat data and below the threshold."""
    rng = random.Random(0)
    for trial in range(40):
        items = [chr(97 + x) for x in range(rng.randint(1, 9))]
        rows = [frozenset(x for x in items if rng.random() < (0.5 if trial % 2 else 0.2)) for _ in range(rng.randint(0, 25))]
        y = best_of(rows, 5)
        assert y == brute_best(rows, 5)
        more = [*rows, frozenset(x for x in items if rng.random() < 0.6)]
        z = best_of(more, 5)
        assert all(0 <= b - a <= 1 for a, b in zip(y, z, strict=True))
        assert best_of(rows, 5, 3) == [max(3, v) for v in y]
    one = [frozenset(x) for x in ["a"] * 10 + ["b"] * 10 + ["c"] * 10 + ["de"] * 10]
    assert best_of(one, 2) == [10, 10] and best_of([*one, frozenset("de")], 2) == [11, 11]


def test_flat_data_needs_no_bound():
    rng = random.Random(0)
    rows = [frozenset(str(x) for x in range(18) if rng.random() < 0.5) for _ in range(60)]
    assert best_of(rows, 4) == brute_best(rows, 4)


def test_best_supports_of_wide_data(spark, monkeypatch):
    rng = random.Random(4)
    sets = [[str(x) for x in range(30) if rng.random() < 0.2] for _ in range(60)]
    df = frame(spark, [s for s in sets if s])
    want = brute_best([frozenset(s) for s in sets], 4)
    assert exact.best_supports(df, exact.item_supports(df), 4) == want
    assert exact.best_supports(df, exact.item_supports(df), 4, gather=0) == want
    monkeypatch.setattr(exact, "WIDE", 5)
    assert exact.best_supports(df, exact.item_supports(df), 4) == want


def test_best_supports_need_few_items_of_wide_data(spark, small, monkeypatch):
    """Only items that can beat the best set of the most frequent ones get a bit, of very many words too."""
    asked = []
    monkeypatch.setattr(exact, "pattern_table", lambda tx, items: asked.append(len(items)) or pattern_table(tx, items))
    tx = workload(spark, small, "doc_words").df
    words_ = [frozenset(r["items"]) for r in tx.collect()]
    assert exact.best_supports(tx, exact.item_supports(tx), 2) == brute_best(words_, 2)
    assert sum(asked) <= 2 * exact.HEAD


def flat_attributes(n):
    rng = random.Random(1)
    return [[f"{a}={rng.randrange(v)}" for a, v in enumerate((3, 4, 5, 5, 5, 6))] for _ in range(n)]


def test_best_by_size_counts_pairs_at_once():
    """Attributes of which no set is much more frequent than others: supports are not asked for set by set."""

    class Counting(Gathered):
        asked = 0

        def children(self, sets):
            self.asked += len(sets)
            return super().children(sets)

    rows = [frozenset(x) for x in flat_attributes(300)]
    counts = {x: sum(x in t for t in rows) for x in set().union(*rows)}
    p = Counting(rows, sorted(counts, key=lambda x: (-counts[x], x)))
    want = [max(sum(set(c) <= t for t in rows) for c in combinations(sorted(counts), i)) for i in (1, 2, 3)]
    assert exact.best_by_size(p, 4)[:3] == want and p.asked <= 1


def test_best_supports_beyond_the_driver_take_few_jobs(spark, monkeypatch):
    made = []
    monkeypatch.setattr(exact, "Patterns", lambda *a: made.append(Patterns(*a)) or made[-1])
    df = frame(spark, flat_attributes(200))
    supports = exact.item_supports(df)
    gathered = exact.best_supports(df, supports, 5)
    assert exact.best_supports(df, supports, 5, gather=0) == gathered
    assert all(p.bits is None and p.jobs <= 3 for p in made[-2:])


def test_no_plan_has_the_secret(spark, small):
    """The key of a private release is in no plan, and each step draws with a key of its own."""
    from shroudset.functions.noise import sub_key, uniform_column
    from shroudset.operators.mechanisms import laplace as laplace_rows

    key = "0123456789abcdef" * 4
    tx = workload(spark, small, "doc_words")
    rnd = Randomness(key, "laplace", True)
    supports = exact.item_supports(tx.df, tx.universe)
    frames = [
        preprocess.truncate(tx.df, 5, key, True), preprocess.choose_length(tx.df, 1.0, 64, rnd), preprocess.choose_count(supports, 20, 1.0, rnd, 20), preprocess.items_by_laplace(supports, 5, 5, 1.0, rnd),
        preprocess.items_by_draws(supports, 5, 1.0, rnd), laplace_rows(supports, "n", 1, 1.0, ["item"], key, secret=True), supports.select(uniform_column(key, "x", F.col("item"), secret=True)),
    ]
    for df in frames:
        text = df._jdf.queryExecution().toString()
        assert not any(k in text for k in (key, sub_key(key, "truncate"), sub_key(key, "draws")))
    cut = preprocess.truncate(tx.df, 5, key, True)
    assert cut.filter(F.size("items") > 5).count() == 0 and cut.count() == tx.df.count()
    same = [mine_topk(tx, 5, 2.0, "window", MinerConfig(private=True, key=key)).named() for _ in range(2)]
    assert same[0] == same[1]


def test_branches_are_tested_once():
    chosen = selector("branches", 10, 1.0, 1.0, 20, 4, Draws(1, "off"))
    supports = np.asarray([1.0, 50.0, 60.0])
    assert chosen.select([0, 1, 2], supports, 5) == 1
    assert chosen.select([0, 2], supports[[0, 2]], 5) == 2
    assert chosen.account.paid == 3
    assert chosen.select([0], supports[:1], 6) is None and chosen.account.paid == 4


def test_long_cliques_keep_every_pair():
    parts = baselines.clique_parts(list(range(3, 32)), 12)
    assert all(p.bit_count() <= 12 for p in parts)
    assert all(any(p >> a & p >> b & 1 for p in parts) for a, b in combinations(range(3, 32), 2))
    assert baselines.clique_parts([1, 4], 12) == [0b10010]


def test_sources_and_sinks(spark, small, tmp_path):
    (tmp_path / "baskets.txt").write_text("a b c\nb  c\n\nc\n")
    tx = from_delimited(spark, str(tmp_path / "baskets.txt"))
    assert sorted(tuple(r["items"]) for r in tx.df.collect()) == [("a", "b", "c"), ("b", "c"), ("c",)]
    rows = from_rows(spark.createDataFrame([(1, "a"), (1, "a"), (2, None), (None, "b")], "t int, i string"), "t", "i")
    assert [r["items"] for r in rows.df.collect()] == [["a"]]
    out = mine_topk(tx, 3, 50.0, 1).frame(spark)
    for form in ("parquet", "json", "csv"):
        save_release(out, str(tmp_path / form), form)
    assert spark.read.parquet(str(tmp_path / "parquet")).count() == out.count()
    assert session_transactions(read_table(spark, small, "events")).df.count() > 0
    frame(spark, TOY).createOrReplaceTempView("toy_rows")
    assert sql_release(spark, "SELECT tid, items FROM toy_rows", 3, 10.0).count() == 3


def test_release_of_nothing(spark):
    p = over(spark, [["a"]], ["a"])
    top, n, _ = release(None, p, search.Found(), 3, 1.0, Randomness(1), MinerConfig())
    assert top == [] and n == 0


@pytest.mark.parametrize("sets", [["ab"] * 6 + ["ac"] * 5 + ["bc"] * 4 + ["d"] * 3, ["ab"] * 5 + ["cd"] * 5 + ["e"] * 4])
def test_release_without_noise_is_what_reaches_the_threshold(spark, sets):
    """Pairs and items below it are not released, whatever size comes closest; ties with the k-th are."""
    tx = from_arrays(frame(spark, sets), spark.createDataFrame([(x,) for x in "abcde"], "item string"))
    every = {frozenset(c): n for i in (1, 2) for c in combinations("abcde", i) if (n := sum(set(c) <= set(s) for s in sets))}
    for k in (3, 5):
        tau = sorted(every.values())[-k]
        assert mine_topk(tx, k, 1.0, 1, MinerConfig(noise="off")).named() == pytest.approx({s: n for s, n in every.items() if n >= tau})


def test_measures():
    a, b, c = frozenset("a"), frozenset("b"), frozenset("ab")
    assert metrics.f_score({a, b}, {a, c}, 2) == 0.5
    assert metrics.f_score_ties({a: 5, b: 4, c: 3}, 4, 3) == pytest.approx(2 / 3)
    assert metrics.average_relative_error({a: 90.0}, {a: 100}, 1000, 1) == pytest.approx(0.1)
    assert metrics.average_relative_error({a: 3.0}, {a: 1}, 1000, 1) == pytest.approx(2 / 5)
    assert metrics.support_ratio({a: 50}, {a: 100}) == 0.5


def test_cliques():
    edges = [0b011, 0b110, 0b101, 0b11000]
    assert set(baselines.maximal_cliques(6, edges)) == {0b000111, 0b011000, 0b100000}


def test_table_functions(spark):
    register_table_functions(spark)
    assert [r["part"] for r in spark.sql("SELECT part FROM bins(11) ORDER BY part").collect()] == [0, 1, 2, 3, 8, 9, 10, 11]
    rows = spark.sql("SELECT t.m, p.part FROM VALUES (5L), (0L), (CAST(null AS BIGINT)), (1L << 62) AS t(m), LATERAL subsets(t.m) AS p").collect()
    assert sorted(tuple(r) for r in rows) == [(5, 1), (5, 4), (5, 5), (1 << 62, 1 << 62)]
