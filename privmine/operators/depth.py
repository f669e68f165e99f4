"""The largest itemset size worth mining, found privately from the largest support of each size."""

from __future__ import annotations

import math

from privmine.functions.noise import NoiseSource


def fill_profile(best: dict[int, int], n_outcomes: int, floor: float, tail: str = "floor") -> list[float]:
    """One value for each size from 1. Sizes that were not mined get the floor, or a copy of the last one.

    With ``copy_last`` a cell can change by more than one between neighbouring databases, as the depth
    that was mined changes; ``floor`` takes max(value, floor), which changes by one at most.
    """
    if tail == "floor":
        return [max(float(best.get(size, 0)), float(math.ceil(floor))) for size in range(1, n_outcomes + 1)]
    last, out = 0.0, []
    for size in range(1, n_outcomes + 1):
        last = float(best.get(size, last))
        out.append(last)
    return out


def find_depth(profile: list[float], minsup: float, eps: float, noise: NoiseSource, method: str = "bisect", stage: str = "depth") -> int:
    """The largest size whose value exceeds ``minsup``, 0 if none. The profile never rises with size.

    ``scan`` splits eps over all sizes, ``bisect`` over the probes of a binary search among size and none.
    """
    n = len(profile)
    if method == "scan":
        passing = [size for size in range(1, n + 1) if profile[size - 1] + noise.draw(eps / n, stage, size) > minsup]
        return max(passing, default=0)
    probes = max(1, math.ceil(math.log2(n + 1)))
    low, high = 0, n
    while low < high:
        mid = (low + high + 1) // 2
        if profile[mid - 1] + noise.draw(eps / probes, stage, mid) > minsup:
            low = mid
        else:
            high = mid - 1
    return low
