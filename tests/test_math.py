"""Numbers and worked inputs that need no Spark."""

import math
import random
from itertools import combinations

import pytest

from privmine.functions.noise import NoiseSource
from privmine.operators.depth import fill_profile, find_depth
from privmine.operators.histogram import choose_cap, post_process
from privmine.operators.support import Tree, sparse_zero_cells
from privmine.operators.truncate import GreedyCut, cover_score, optimal_cut
from privmine.plans import bounds, inference
from privmine.plans.budget import BudgetLedger
from privmine.plans.config import BudgetPlan, CapPolicy


def kernel(scored, cap, **more):
    return GreedyCut([(c, s) for c, s in scored.items()], cap, **more)


def test_greedy_worked_example():
    for refresh in ("compound", "rebase"):
        for overflow in ("skip", "partial"):
            cutter = kernel({(1, 2): 10, (2, 3): 8, (4, 5): 9}, 3, refresh=refresh, overflow=overflow)
            assert cutter.cut([1, 2, 3, 4, 5]) == [1, 2, 3]
            first = next(cutter.trace([1, 2, 3, 4, 5]))[1]
            assert {cutter.sets[k]: w / 2 for k, w in first.items()} == {(2, 3): 12, (4, 5): 9}


def test_greedy_options():
    two = {(1, 2): 10, (3, 4): 9, (4, 5): 1}
    assert kernel(two, 3).cut([1, 2, 3, 4, 5]) == [1, 2]
    assert kernel(two, 3, overflow="partial").cut([1, 2, 3, 4, 5]) == [1, 2, 3]
    seven, row = {(1, 2): 20, (6, 7): 17, (3, 4): 14, (2, 5): 8}, [1, 2, 3, 4, 5, 6, 7]
    assert kernel(seven, 6).cut(row) == [1, 2, 5, 6, 7]
    assert kernel(seven, 6, overflow="partial").cut(row) == [1, 2, 3, 5, 6, 7]
    for overflow in ("skip", "partial"):
        assert kernel(seven, 6, refresh="rebase", overflow=overflow).cut(row) == [1, 2, 3, 4, 6, 7]


def test_greedy_against_random_and_best():
    rng = random.Random(5)
    greedy = chance = 0
    for _ in range(60):
        row = sorted(rng.sample(range(12), 8))
        scored = {c: rng.randrange(1, 50) for c in rng.sample(list(combinations(range(12), 2)), 20)}
        kept = set(kernel(scored, 4).cut(row))
        assert kept <= set(row) and len(kept) <= 4
        own = [(c, s) for c, s in scored.items()]
        best = cover_score(optimal_cut(row, own, 4), own)
        assert cover_score(kept, own) <= best
        greedy += cover_score(kept, own)
        chance += cover_score(set(rng.sample(row, 4)), own)
    assert greedy > chance


def test_sensitivity():
    assert bounds.sensitivity_level(2, 3, 3) == 3 and bounds.exact_sensitivity([(2, 3), (4, 5), (6, 7)], 2, 3) == 1
    pairs = list(combinations(range(4), 2))
    assert bounds.sensitivity_level(2, 3, len(pairs)) == bounds.exact_sensitivity(pairs, 2, 3) == 3
    assert bounds.sensitivity_level(2, 3, 6, doubling=2) == 6
    rng = random.Random(1)
    for _ in range(30):
        some = rng.sample(list(combinations(range(7), 2)), rng.randrange(1, 15))
        assert bounds.exact_sensitivity(some, 2, 4) <= bounds.sensitivity_level(2, 4, len(some))


def test_bounds():
    assert bounds.eps_lower_bound(3340, 310, 0.2, 0.5) == pytest.approx(18.373901452938, abs=1e-9)
    assert bounds.count_itemsets(1657, 5) == 103_782_182_006_149
    grows = [bounds.eps_lower_bound(n, 310, 0.2, 0.5) for n in (10, 100, 1000)]
    assert grows == sorted(grows)
    assert bounds.eps_sufficient(2000, 5, 310, 0.2, 0.5) < bounds.eps_sufficient(2000, 10, 310, 0.2, 0.5)


def test_inference_fixtures():
    hist = {2: 0.5, 4: 0.5}
    ratio = inference.retain(hist, 2, 2)
    assert ratio == pytest.approx(7 / 12)
    assert inference.mean_original(70, ratio) == pytest.approx(120)
    assert float(inference.max_original(70, 1.0, 0.01)) == pytest.approx(100.4108172)
    assert float(inference.max_original(70, ratio, 0.01)) == pytest.approx(172.1328295)
    assert float(inference.max_original(0, 1.0, 0.01)) == pytest.approx(9.2103404)
    assert float(inference.max_original(100, 1.0, 0.01)) == pytest.approx(135.3011248)
    for (noisy, rate), (report, extend) in {(70, 0.1): (120.0595498, 171.9785522), (0, 0.1): (16.2999970, 40.7636660), (-5, 0.1): (16.2999970, 40.7636660), (3, 0.5): (6.0167351, 26.2341856)}.items():
        assert inference.report_estimate(noisy, rate, 200, ratio) == pytest.approx(report, abs=1e-6)
        assert inference.extend_estimate(noisy, rate, 200, ratio, 0.01) == pytest.approx(extend, abs=1e-6)
    assert inference.cutoffs(100, 0.1, 200, ratio, 0.01) == (59, 35)
    assert inference.rho_lower_bound(100.4108172, 0.01) in (69, 70)


def test_cutoffs_equal_direct_evaluation():
    for minsup, rate, n, ratio in ((100, 0.1, 200, 0.6), (20, 0.5, 80, 0.9), (5, 0.05, 60, 0.3)):
        report, extend = inference.cutoffs(minsup, rate, n, ratio, 0.01)
        last = (-1.0, -1.0)
        for noisy in range(-30, n + 30):
            now = (inference.report_estimate(noisy, rate, n, ratio), inference.extend_estimate(noisy, rate, n, ratio, 0.01))
            assert now[1] >= now[0] and now[0] >= last[0] - 1e-9 and now[1] >= last[1] - 1e-9
            assert (report is not None and noisy >= report) == (now[0] >= minsup)
            assert (extend is not None and noisy >= extend) == (now[1] >= minsup)
            last = now


def test_survival():
    assert inference.survival(5, 2, 3) == pytest.approx(math.comb(3, 2) / math.comb(5, 2))
    assert inference.survival(3, 2, 3) == 1 and inference.survival(9, 4, 3) == 0


def test_depth():
    none, y = NoiseSource("none"), [100.0, 60.0, 30.0, 8.0]
    for method in ("scan", "bisect"):
        assert find_depth(y, 20, 1.0, none, method) == 3
        assert find_depth(y, 200, 1.0, none, method) == 0 and find_depth(y, 1, 1.0, none, method) == 4
    best = {1: 100, 2: 60, 3: 30}
    assert fill_profile(best, 6, 5, "copy_last") == [100, 60, 30, 30, 30, 30] and find_depth(fill_profile(best, 6, 5, "copy_last"), 20, 1.0, none) == 6
    assert find_depth(fill_profile(best, 6, 5, "floor"), 20, 1.0, none) == 3


def test_budgets():
    plan = BudgetPlan()
    assert plan.histogram(1.0) == pytest.approx(0.05) and plan.histogram(0.1) == pytest.approx(0.01)
    assert plan.levels(1.0, 2) == [0.5, 0.5] and plan.histogram(0.2) == pytest.approx(0.02)
    ledger = BudgetLedger(1.0)
    assert ledger.spend("a", 0.5, 4) == pytest.approx(0.125)
    ledger.spend("b", 0.5)
    with pytest.raises(ValueError):
        ledger.spend("c", 0.01)
    ledger.assert_within(1.0)
    assert CapPolicy.fixed(4).choose(2, {}) == 4 and CapPolicy.table({2: 9}).choose(3, {"cap": 5}) == 5
    state = {"card_max": 25, "n_candidates": 300, "eps": 0.5, "minsup": 295, "cap": 6}
    assert 2 <= CapPolicy.budgeted().choose(2, state) < 25


def test_caps():
    hist = {1: 0.5, 2: 0.3, 3: 0.1, 4: 0.1}
    assert choose_cap(hist) == 3 and choose_cap({1: 0.1, 2: 0.1}) == 2
    assert post_process({1: 0.5, 2: -0.1, 3: 0.2}, "clamp") == {1: 0.5, 2: 0.0, 3: 0.2}
    assert post_process({1: 0.5, 2: -0.1, 3: 0.2}, "monotone_tail") == {1: 0.5, 2: 0.0, 3: 0.0}


def test_geometric_law():
    noise, rate = NoiseSource("keyed", "7"), 0.4
    draws = [noise.draw(rate, "t", k) for k in range(60_000)]
    a = math.exp(-rate)
    for z in range(-4, 5):
        assert sum(d == z for d in draws) / len(draws) == pytest.approx((1 - a) / (1 + a) * a ** abs(z), abs=0.006)
    assert abs(sum(draws) / len(draws)) < 0.05
    assert NoiseSource.secure().seed != NoiseSource.secure().seed


def test_tree_and_sparse_cells():
    rng = random.Random(2)
    for size in (1, 2, 3, 4):
        some = [tuple(sorted(c)) for c in rng.sample(list(combinations(range(10), size)), 8)]
        tree = Tree(some)
        for _ in range(40):
            row = sorted(rng.sample(range(10), rng.randrange(size, 10)))
            assert sorted(some[k] for k in tree.found(row)) == sorted(c for c in some if set(c) <= set(row))
    n, rate, cut = 100_000, 0.3, 12
    a = math.exp(-rate)
    assert sparse_zero_cells(n, rate, cut, 0.37) == pytest.approx(n * a**cut / (1 + a), rel=0.2)
