"""Top-k of one size: supports are flattened below a bound, k draws by the exponential mechanism, then noise."""

from __future__ import annotations

import math
from itertools import combinations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from privmine.functions.noise import NoiseSource
from privmine.operators.exact import exact_levelwise, exact_topk
from privmine.operators.support import count_by_tree, key_of
from privmine.plans.budget import BudgetLedger


def topk_fixed_size(tx: DataFrame, n_items: int, size: int, k: int, eps: float, noise: NoiseSource, gamma: float | None = None, confidence: float = 0.1, ledger: BudgetLedger | None = None) -> DataFrame:
    """(itemset, noisy). Half of ``eps`` for the draws, half for the noise on what was drawn.

    Itemsets under the bound are as good as each other; they are drawn together, as the largest of as many
    Gumbel variables, and a draw among them is a random itemset that is not listed. What was drawn is then
    counted, whichever way it was drawn.
    """
    spark, noise = tx.sparkSession, noise.for_release()
    ledger = ledger or BudgetLedger(eps)
    ledger.spend("draws", eps / 2, 2 * k, size)
    ledger.spend("counts", eps / 2, k, size)
    kth = exact_topk(tx, k, size).agg(F.min("support")).first()[0] or 0
    universe = math.comb(n_items, size)
    if gamma is None:
        gamma = 4 * k / eps * (math.log(k / confidence) + math.log(universe))
    bound = max(1.0, kth - gamma)
    listed = exact_levelwise(tx, bound, size, strict=False).where(F.col("size") == size)
    slope = eps / (4 * k)
    drawn = listed.withColumn("s", F.col("support") * F.lit(slope) + noise.gumbel(f"draw{size}", key_of("itemset")))
    best = drawn.orderBy(F.desc("s"), "itemset").limit(k).collect()
    unseen = universe - listed.count()
    rest: list[float] = []
    if unseen > 0 and noise.kind != "none":
        # the k largest of `unseen` Gumbel variables, through the gaps of a Poisson process
        gaps = np.cumsum([-math.log(noise.unit(f"unseen{size}", j, "e")) for j in range(min(k, unseen))])
        rest = [slope * (kth - gamma if kth > gamma else bound) - math.log(g / unseen) for g in gaps]
    taken = sorted([(-r["s"], tuple(r["itemset"])) for r in best] + [(-s, None) for s in rest], key=lambda x: x[0])[:k]
    chosen = [itemset for _, itemset in taken if itemset is not None]
    chosen += unlisted(listed, n_items, size, sum(itemset is None for _, itemset in taken), noise.unit(f"which{size}", k, "w"))
    if not chosen:
        return spark.createDataFrame([], "itemset array<int>, noisy long")
    support = {tuple(r["itemset"]): r["support"] for r in count_by_tree(tx, sorted(chosen)).collect()}
    rows = [(list(itemset), support.get(itemset, 0) + noise.draw(eps / (2 * k), f"out{size}", "|".join(map(str, itemset)))) for itemset in chosen]
    return spark.createDataFrame(rows, "itemset array<int>, noisy long")


def unlisted(listed: DataFrame, n_items: int, size: int, wanted: int, unit: float) -> list[tuple[int, ...]]:
    """``wanted`` random itemsets that are not in ``listed``, each once. There must be as many."""
    rng, found = np.random.default_rng(int(unit * (1 << 52))), []
    while len(found) < wanted:
        if (universe := math.comb(n_items, size)) <= 4 * wanted + 1000:
            drawn = [c for _, c in zip(range(universe), combinations(range(n_items), size))]
            drawn = [drawn[i] for i in rng.permutation(len(drawn))]
        else:
            drawn = [tuple(sorted(int(x) for x in rng.choice(n_items, size, replace=False))) for _ in range(2 * wanted + 10)]
        drawn = [c for c in dict.fromkeys(drawn) if c not in found]
        frame = listed.sparkSession.createDataFrame([(i, list(c)) for i, c in enumerate(drawn)], "i int, itemset array<int>")
        new = {r["i"] for r in frame.join(listed.select("itemset"), "itemset", "left_anti").select("i").collect()}
        found += [c for i, c in enumerate(drawn) if i in new]
    return found[:wanted]
