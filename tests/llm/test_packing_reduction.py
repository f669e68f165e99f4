"""The reduction of packing instances against brute force."""

import random
from collections import Counter
from functools import lru_cache

import numpy as np


@lru_cache(None)
def fewest(lengths, capacity):
    """The least number of sequences: the longest document with every set of others that fits."""
    if not lengths:
        return 0
    first, rest = lengths[0], lengths[1:]
    sets = {()}
    for x in rest:
        sets |= {(*s, x) for s in sets if first + sum(s) + x <= capacity}
    return 1 + min(fewest(tuple(sorted((Counter(rest) - Counter(s)).elements(), reverse=True)), capacity) for s in sets)


def test_reduction_keeps_the_optimum():
    from privmine.llm.packing import reduce_dominated

    rng, triples = random.Random(1), 0
    for k in range(600):
        capacity = rng.choice((12, 20, 31))
        pool = range(1, capacity + 1) if k % 2 else [rng.randint(max(1, capacity // 8), capacity // 2 + 2) for _ in range(4)]
        lengths = tuple(sorted((rng.choice(pool) for _ in range(rng.randint(1, 8))), reverse=True))
        out = []
        left = reduce_dominated(np.bincount(lengths, minlength=capacity + 1), capacity, out)
        rest = tuple(sorted(np.repeat(np.arange(capacity + 1), left).tolist(), reverse=True))
        assert sorted(rest + tuple(x for fixed, n in out for x in fixed * n), reverse=True) == list(lengths)
        assert sum(n for _, n in out) + fewest(rest, capacity) == fewest(lengths, capacity), lengths
        triples += sum(len(fixed) == 3 for fixed, _ in out)
    assert triples > 50


def test_last_short_document_finds_room():
    from privmine.llm.packing import solve

    assert sum(n for _, n in solve({1500: 1, 300: 1, 200: 1})) == 1
