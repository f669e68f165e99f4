"""Bounds on sensitivity and on the privacy that useful output allows."""

from __future__ import annotations

import math
from itertools import combinations


def sensitivity_singletons(cap: int, doubling: int = 1) -> int:
    return doubling * cap


def sensitivity_histogram(doubling: int = 1) -> int:
    """Adding or removing a row changes one cell by one."""
    return doubling


def sensitivity_level(size: int, cap: int, n_queries: int, doubling: int = 1) -> int:
    """A row of ``cap`` items holds at most so many of the queried itemsets."""
    return doubling * min(math.comb(cap, size), n_queries)


def exact_sensitivity(candidates: list[tuple[int, ...]], size: int, cap: int, limit: int = 200_000) -> int:
    """Most candidates within any ``cap`` items; the bound of :func:`sensitivity_level` if that takes too long."""
    items = sorted({x for c in candidates for x in c})
    if size == 1:
        return min(cap, len(candidates))
    width = min(cap, len(items))
    if math.comb(len(items), width) > limit:
        return sensitivity_level(size, cap, len(candidates))
    sets = [frozenset(c) for c in candidates]
    return max((sum(s <= chosen for s in sets) for chosen in map(frozenset, combinations(items, width))), default=0)


def eps_lower_bound(n: int, minsup: float, delta: float, eta: float) -> float:
    """The least epsilon of a private method that is (delta, eta)-useful; it grows with the alphabet."""
    return (n * math.log(2) + math.log1p(-(2.0**-n) if n < 1000 else 0.0) + math.log((1 - eta) / eta)) / (2 * delta * minsup + 2)


def eps_sufficient(n: int, cap: int, minsup: float, delta: float, eta: float) -> float:
    """Enough for singletons if rows hold at most ``cap`` items: every noise draw within delta * minsup, by a union bound."""
    return cap / (delta * minsup) * math.log(2 * n / eta)


def count_itemsets(n: int, max_size: int) -> int:
    return sum(math.comb(n, k) for k in range(1, max_size + 1))
