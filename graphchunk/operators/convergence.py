"""Rules that end a run before nothing changes any more.  A rule takes the ledger so far and says whether to stop."""

from __future__ import annotations

from collections.abc import Callable

Rule = Callable[[list[dict]], bool]


def true() -> Rule:
    """Only when a sweep changes nothing (every engine stops then by itself)."""
    return lambda ledger: ledger[-1]["updates"] == 0


def max_iter(k: int) -> Rule:
    return lambda ledger: len(ledger) >= k


def relative(q_base: float, share: float) -> Rule:
    """Modularity has reached a share of a baseline's."""
    return lambda ledger: ledger[-1]["q"] >= share * q_base


def modularity(q: float) -> Rule:
    return lambda ledger: ledger[-1]["q"] >= q


def label_count(k: int) -> Rule:
    """No more than k communities are left."""
    return lambda ledger: ledger[-1]["labels"] <= k


def size_range(n: int, low: float, high: float) -> Rule:
    """The mean community size of n vertices lies in a range."""
    return lambda ledger: low <= n / max(1, ledger[-1]["labels"]) <= high


def min_updates(u: int) -> Rule:
    return lambda ledger: ledger[-1]["updates"] < u


def min_gain(percent: float) -> Rule:
    """A sweep raised modularity by less than ``percent``."""

    def rule(ledger: list[dict]) -> bool:
        if len(ledger) < 2:
            return False
        old, new = ledger[-2]["q"], ledger[-1]["q"]
        return new - old < abs(old) * percent / 100

    return rule


def any_of(*rules: Rule) -> Rule:
    return lambda ledger: any(r(ledger) for r in rules)
