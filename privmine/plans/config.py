"""Run parameters."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from math import comb

from privmine.functions.noise import NoiseSource


@dataclass(frozen=True)
class BudgetPlan:
    """How a total is split: histogram share, shares of the depth and of the k-th support, weights of levels."""

    hist_ceiling: float = 0.05
    hist_fraction: float = 0.1
    depth_share: float = 0.1
    kth_share: float = 0.1
    level_weights: tuple[float, ...] | None = None

    def histogram(self, eps: float) -> float:
        return min(self.hist_ceiling, self.hist_fraction * eps)

    def levels(self, eps: float, max_size: int) -> list[float]:
        weights = self.level_weights or (1.0,) * max_size
        return [eps * w / sum(weights[:max_size]) for w in weights[:max_size]]


@dataclass(frozen=True)
class CapPolicy:
    """The cap of a level of two or more. All its inputs are public or already noisy."""

    choose: Callable[[int, dict], int]

    @classmethod
    def first_level(cls) -> CapPolicy:
        return cls(lambda size, state: state["cap"])

    @classmethod
    def fixed(cls, cap: int) -> CapPolicy:
        return cls(lambda size, state: cap)

    @classmethod
    def table(cls, caps: dict[int, int]) -> CapPolicy:
        return cls(lambda size, state: caps.get(size, state["cap"]))

    @classmethod
    def budgeted(cls, noise_fraction: float = 0.25) -> CapPolicy:
        """The largest cap whose noise stays under a fraction of the threshold."""

        def choose(size: int, state: dict) -> int:
            cap = max(size, 1)
            while cap < state["card_max"]:
                fan = min(comb(cap + 1, size), state["n_candidates"])
                if 2**0.5 * fan / state["eps"] > noise_fraction * state["minsup"]:
                    break
                cap += 1
            return cap

        return cls(choose)


@dataclass(frozen=True)
class MinerConfig:
    eps: float = 1.0
    rel_minsup: float | None = None
    minsup: float | None = None
    rho: float = 0.01
    coverage: float = 0.85
    card_max: int = 64
    cap: int | None = None
    max_size: int | None = None
    size_limit: int | None = None  # of the search for the depth; none: the alphabet or card_max
    cut: str = "greedy"  # greedy, random, none
    longer: str = "cut"  # rows of over card_max items in a run without a cut: cut to it, or keep (no privacy for those)
    recut: str = "per_level"  # per_level, once
    thresholds: str = "dual"  # dual, single
    retain_mode: str = "random"  # random, none
    refresh: str = "compound"  # compound, rebase
    overflow: str = "skip"  # skip, partial
    neighbour: str = "add_remove"  # add_remove, replace
    hist_post: str = "raw"  # raw, clamp, monotone_tail
    strict: bool = True
    floor_fraction: float = 0.05
    depth_method: str = "bisect"  # bisect, scan
    tail: str = "floor"  # floor, copy_last
    zero_cells: str = "each"  # each, lazy: noise on every item without rows, or only on as many as pass
    max_candidates: int = 200_000
    budget: BudgetPlan = field(default_factory=BudgetPlan)
    policy: CapPolicy = field(default_factory=CapPolicy.first_level)
    noise: NoiseSource = field(default_factory=NoiseSource)

    def threshold(self, n: int) -> float:
        return self.minsup if self.minsup is not None else self.rel_minsup * n

    @property
    def doubling(self) -> int:
        """Replacing a row changes a count vector twice as much as adding or removing one."""
        return 2 if self.neighbour == "replace" else 1
