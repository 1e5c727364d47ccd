"""Selection of an extension in the search: the sequence mechanism and the variants before it.

A selector is asked with a set, the ranks that may extend it and the exact supports of the extensions;
it answers a rank or None (no extension is frequent) and keeps its own account.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

from shroudset.functions.noise import gumbel, laplace, uniform

NONE = "none"


@dataclass
class Account:
    paid: int = 0
    free: int = 0
    spent: float = 0.0


class Draws:
    """Fresh noise for every call and outcome."""

    def __init__(self, seed: object, noise: str) -> None:
        self.seed, self.noise = seed, noise

    def laplace(self, scale: float, *labels: object) -> float:
        return 0.0 if self.noise == "off" else laplace(uniform(self.seed, *labels), scale)

    def gumbel(self, *labels: object) -> float:
        return 0.0 if self.noise == "off" else gumbel(uniform(self.seed, *labels))


@dataclass
class SequenceMechanism:
    """Exponential mechanism over all extensions and one dummy, which scores a hidden noisy threshold.

    The threshold gets its noise once and is never shown. Choosing an extension pays one share; the dummy
    is free, because its score is the same whatever the data are. After `limit` paid answers only the
    dummy is answered. The whole sequence costs eps_threshold + limit * share.
    """

    tau: float
    eps_threshold: float
    eps_selection: float
    limit: int
    draws: Draws
    account: Account = field(default_factory=Account)

    def __post_init__(self) -> None:
        self.share = self.eps_selection / self.limit if self.limit else 0.0
        self.__hidden = self.tau + (self.draws.laplace(1 / self.eps_threshold, "threshold") if self.eps_threshold else 0.0)

    def _threshold(self) -> float:
        return self.__hidden

    @property
    def left(self) -> float:
        return (self.limit - self.account.paid) * self.share

    def select(self, ranks: list[int], supports: np.ndarray, s: int = 0) -> int | None:
        if self.draws.noise == "off":
            good = [(-int(n), r) for r, n in zip(ranks, supports, strict=True) if n >= self.tau and n > 0]
            if good:
                self.account.paid += 1
                return min(good)[1]
            self.account.free += 1
            return None
        if self.account.paid >= self.limit:
            self.account.free += 1
            return None
        call = self.account.paid + self.account.free
        race = [(self.share * float(n) + self.draws.gumbel("sem", call, r), r) for r, n in zip(ranks, supports, strict=True)]
        best = max(race)
        if self.share * self._threshold() + self.draws.gumbel("sem", call, NONE) > best[0]:
            self.account.free += 1
            return None
        self.account.paid += 1
        self.account.spent += self.share
        return best[1]


@dataclass
class NoisyBranches:
    """Each branch is tested by itself, once: noisy support against a noisy threshold, one share for every test."""

    tau: float
    eps: float
    tests: int
    draws: Draws
    account: Account = field(default_factory=Account)
    failed: dict[int, set[int]] = field(default_factory=dict)  # by the set that was to be extended

    def __post_init__(self) -> None:
        self.share = self.eps / (self.tests + 1)
        self.threshold = self.tau + self.draws.laplace(1 / self.share, "threshold")

    @property
    def left(self) -> float:
        return (self.tests - self.account.paid) * self.share

    def select(self, ranks: list[int], supports: np.ndarray, s: int = 0) -> int | None:
        failed = self.failed.setdefault(s, set())
        for r, n in zip(ranks, supports, strict=True):
            if r in failed:
                continue
            if self.account.paid >= self.tests:
                return None
            self.account.paid += 1
            self.account.spent += self.share
            if n + self.draws.laplace(1 / self.share, "branch", self.account.paid, r) >= self.threshold:
                return r
            failed.add(r)
        return None


@dataclass
class BestThenTest:
    """The exponential mechanism picks the best branch, then its noisy support is tested: two shares; failing ends the siblings."""

    tau: float
    eps: float
    tests: int
    draws: Draws
    account: Account = field(default_factory=Account)

    def __post_init__(self) -> None:
        self.share = self.eps / (2 * self.tests + 1)
        self.threshold = self.tau + self.draws.laplace(1 / self.share, "threshold")

    @property
    def left(self) -> float:
        return (self.tests - self.account.paid) * 2 * self.share

    def select(self, ranks: list[int], supports: np.ndarray, s: int = 0) -> int | None:
        if self.account.paid >= self.tests:
            return None
        self.account.paid += 1
        self.account.spent += 2 * self.share
        at = max(range(len(ranks)), key=lambda k: self.share * float(supports[k]) + self.draws.gumbel("best", self.account.paid, ranks[k]))
        return ranks[at] if supports[at] + self.draws.laplace(1 / self.share, "test", self.account.paid) >= self.threshold else None


@dataclass
class PayingDummy:
    """A dummy with the exact threshold as its score; every answer pays, the dummy too."""

    tau: float
    eps: float
    tests: int
    draws: Draws
    account: Account = field(default_factory=Account)

    def __post_init__(self) -> None:
        self.share = self.eps / self.tests

    @property
    def left(self) -> float:
        return (self.tests - self.account.paid) * self.share

    def select(self, ranks: list[int], supports: np.ndarray, s: int = 0) -> int | None:
        if self.account.paid >= self.tests:
            return None
        call = self.account.paid
        self.account.paid += 1
        self.account.spent += self.share
        # The threshold moves with the data in the same direction as supports.
        race = [(self.share * float(n) + self.draws.gumbel("dummy", call, r), r) for r, n in zip(ranks, supports, strict=True)]
        best = max(race)
        return best[1] if best[0] >= self.share * self.tau + self.draws.gumbel("dummy", call, NONE) else None


def selector(kind: str, tau: float, eps_threshold: float, eps_selection: float, limit: int, lam: int, draws: Draws) -> SequenceMechanism | NoisyBranches | BestThenTest | PayingDummy:
    """kind: sequence, branches, best_then_test or paying_dummy; the caps on tests are public numbers."""
    eps = eps_threshold + eps_selection
    if kind == "sequence":
        return SequenceMechanism(tau, eps_threshold, eps_selection, limit, draws)
    if kind == "branches":
        return NoisyBranches(tau, eps, max(1, lam * limit), draws)
    if kind == "best_then_test":
        return BestThenTest(tau, eps, max(1, 2 * limit), draws)
    if kind == "paying_dummy":
        return PayingDummy(tau, eps, max(1, 2 * limit), draws)
    raise ValueError(kind)
