"""What a noisy count of a cut database says about the support in the original.

A random cut to ``cap`` keeps an itemset of a longer row with the chance that ``cap`` of its items hold
all of the itemset. Averaged over the (noisy) histogram of lengths this is the retention. The support in
the cut database follows a two-sided geometric law around its noisy value, restricted to 0..N. Two means
over that law estimate the original support: one by dividing by the retention (report), one that also
allows for an unlucky cut with tail mass rho (extend).
"""

from __future__ import annotations

import math

import numpy as np


def survival(h: int, size: int, cap: int) -> float:
    """Chance that an itemset of a row of ``h`` items outlives a random cut to ``cap``."""
    if size > cap:
        return 0.0
    if h <= cap:
        return 1.0
    out = 1.0
    for k in range(size):
        out *= (cap - k) / (h - k)
    return out


def retain(hist: dict[int, float], size: int, cap: int) -> float:
    """Mean survival over the lengths that can hold the itemset, within (0, 1]; noisy cells may be negative."""
    weight = sum(f for h, f in hist.items() if h >= size)
    total = sum(f * survival(h, size, cap) for h, f in hist.items() if h >= size)
    if weight <= 0 or total <= 0:
        return 1.0 if cap >= size else 0.0
    return min(1.0, max(1e-6, total / weight))


def mean_original(kept, ratio: float):
    return kept / ratio


def rho_lower_bound(mu: float, rho: float) -> int:
    """The kept support is below this with a chance of at most rho, if its mean is ``mu`` (a Chernoff bound)."""
    return math.floor((1 - math.sqrt(-2 * math.log(rho) / mu)) * mu)


def max_original(kept, ratio: float, rho: float):
    """The original support at which ``kept`` is just the rho-bound; the plain mean where that has no solution."""
    kept, tail = np.asarray(kept, float), -math.log(rho)
    mu = kept + tail + np.sqrt(np.maximum(tail * tail + 2 * tail * kept, 0.0))
    return np.where(kept < -tail / 2, kept, mu) / ratio


def posterior(noisy: int, rate: float, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Values and chances of the kept support; values whose chance is under e^-40 of the mode's are left out."""
    mode, reach = min(max(noisy, 0), n), math.ceil(40 / rate)
    values = np.arange(max(0, mode - reach), min(n, mode + reach) + 1)
    weight = np.exp(-rate * (np.abs(noisy - values) - abs(noisy - mode)))
    return values, weight / weight.sum()


def report_estimate(noisy: int, rate: float, n: int, ratio: float) -> float:
    values, chance = posterior(noisy, rate, n)
    return float((chance * mean_original(values, ratio)).sum())


def extend_estimate(noisy: int, rate: float, n: int, ratio: float, rho: float) -> float:
    values, chance = posterior(noisy, rate, n)
    return float((chance * max_original(values, ratio, rho)).sum())


def least_passing(estimate, minsup: float, n: int) -> int | None:
    """The smallest noisy value whose estimate reaches ``minsup``; both estimates never fall as it grows.

    None if no value passes. Estimates are constant below 0, so -(2^62) stands for "all pass".
    """
    if estimate(n) < minsup:
        return None
    if estimate(0) >= minsup:
        return -(1 << 62)
    low, high = 0, n
    while high - low > 1:
        mid = (low + high) // 2
        low, high = (low, mid) if estimate(mid) >= minsup else (mid, high)
    return high


def cutoffs(minsup: float, rate: float, n: int, ratio: float, rho: float) -> tuple[int | None, int | None]:
    """Noisy values from which an itemset is reported, and extended."""
    return (
        least_passing(lambda x: report_estimate(x, rate, n, ratio), minsup, n),
        least_passing(lambda x: extend_estimate(x, rate, n, ratio, rho), minsup, n),
    )
