"""Top-k by basis sets: a few short item sets that cover the frequent itemsets; a transaction falls in
exactly one bin of each, so the noise of a bin grows with the number of sets only."""

from __future__ import annotations

import math
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from privmine.functions.noise import NoiseSource
from privmine.plans.budget import BudgetLedger
from privmine.operators.exact import exact_topk, singletons
from privmine.operators.support import key_of

RESULT = "size int, itemset array<int>, noisy double"


def pick(scores: DataFrame, count: int, eps: float, stage: str, noise: NoiseSource) -> list[tuple[int, ...]]:
    """``count`` draws without replacement by the exponential mechanism on supports, as one noisy order."""
    noisy = F.col("support") * F.lit(eps / (2 * max(count, 1))) + noise.gumbel(stage, key_of("itemset"))
    return [tuple(r["itemset"]) for r in scores.withColumn("s", noisy).orderBy(F.desc("s"), "itemset").limit(count).select("itemset").collect()]


def cliques(items: list[int], pairs: list[tuple[int, ...]], max_len: int) -> list[tuple[int, ...]]:
    """Basis sets: cliques of the drawn pairs, merged while short enough, and the uncovered items packed in."""
    near: dict[int, set[int]] = {x: set() for x in items}
    for a, b in pairs:
        near[a].add(b)
        near[b].add(a)
    found: list[set[int]] = []
    covered: set[frozenset[int]] = set()
    for a, b in pairs:
        if frozenset((a, b)) in covered:
            continue
        own = {a, b}
        for x in sorted(near[a] & near[b], key=lambda x: (-len(near[x] & near[a]), x)):
            if len(own) < max_len and own <= near[x]:
                own.add(x)
        found.append(own)
        covered |= {frozenset(p) for p in combinations(own, 2)}
    found += [{x} for x in items if not any(x in s for s in found)]
    merged: list[set[int]] = []
    for own in sorted(found, key=lambda s: (-len(s), sorted(s))):
        best = max((m for m in merged if len(m | own) <= max_len), key=lambda m: len(m & own), default=None)
        if best is None:
            merged.append(set(own))
        else:
            best |= own
    return [tuple(sorted(m)) for m in merged]


def bin_counts(tx: DataFrame, bases: list[tuple[int, ...]]) -> DataFrame:
    """(basis, mask, cnt): how many transactions meet each basis in each subset. A task sends a number a bin that it met."""

    def run(batches):
        counts = [np.zeros(1 << len(own), np.int64) for own in bases]
        for part in batches:
            items = part.column(0)
            row = np.repeat(np.arange(len(items)), items.value_lengths().fill_null(0).to_numpy(zero_copy_only=False))
            item = items.flatten().to_numpy(zero_copy_only=False)
            for own, total in zip(bases, counts):
                mask = np.zeros(len(items), np.int64)
                for k, x in enumerate(own):
                    mask[row[item == x]] |= 1 << k
                total += np.bincount(mask, minlength=len(total))
        for basis, total in enumerate(counts):
            met = np.flatnonzero(total)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(met), basis), pa.int32()), pa.array(met, pa.int32()), pa.array(total[met])], names=["basis", "mask", "n"])

    return tx.select("items").mapInArrow(run, "basis int, mask int, n long").groupBy("basis", "mask").agg(F.sum("n").alias("cnt"))


def noisy_bins(tx: DataFrame, bases: list[tuple[int, ...]], eps: float, noise: NoiseSource) -> DataFrame:
    """Noise on every bin of every basis, empty ones included."""
    spark = tx.sparkSession
    cells = spark.createDataFrame([(b, 1 << len(own)) for b, own in enumerate(bases)], "basis int, n int").select("basis", F.explode(F.sequence(F.lit(0), F.col("n") - 1)).alias("mask"))
    key = F.concat_ws(":", F.col("basis").cast("string"), F.col("mask").cast("string"))
    counts = F.coalesce("cnt", F.lit(0)) + noise.geometric(eps / len(bases), "bins", key)
    return cells.join(bin_counts(tx, bases), ["basis", "mask"], "left").select("basis", "mask", counts.alias("noisy"))


def topk_basis(tx: DataFrame, k: int, eps: float, noise: NoiseSource, max_len: int = 12, shares: tuple[float, float, float] = (0.1, 0.4, 0.5), max_size: int | None = None, rank: str = "private", ledger: BudgetLedger | None = None) -> DataFrame:
    """(size, itemset, noisy): the ``k`` best by noisy support, of all sizes up to ``max_len`` (or ``max_size``).

    The number of items is drawn by the exponential mechanism on how near each item's rank comes to the k-th
    support; items and pairs likewise; then every bin gets noise. The ledger has one entry for each.
    """
    spark, noise = tx.sparkSession, noise.for_release()
    ledger = ledger or BudgetLedger(eps)
    for stage, share in zip(("basis items", "basis sets", "basis bins"), shares):
        ledger.spend(stage, eps * share)
    singles = singletons(tx)
    ordered = [r["support"] for r in singles.orderBy(F.desc("support")).collect()]
    top = exact_topk(tx, k, max_size=max_size).agg(F.count(F.lit(1)).alias("n"), F.min("support").alias("kth")).first()
    kth = top["kth"] if top["n"] >= k else 0
    if rank == "private":
        fit = [-abs(s - kth) * eps * shares[0] / 2 - math.log(-math.log(noise.unit("rank", i, "g"))) if noise.kind != "none" else -abs(s - kth) for i, s in enumerate(ordered)]
        n_items = max(range(len(fit)), key=lambda i: fit[i]) + 1 if fit else 0
    else:
        n_items = sum(s >= kth for s in ordered)
    if not n_items:
        return spark.createDataFrame([], RESULT)
    if n_items <= max_len:
        bases = [tuple(sorted(x for (x,) in pick(singles, n_items, eps * shares[1], "items", noise)))]
    else:
        items = sorted(x for (x,) in pick(singles, n_items, eps * shares[1] / 2, "items", noise))
        own = tx.select(F.array_intersect("items", F.lit(items)).alias("items"))
        pairs = own.select("items", F.explode("items").alias("a")).select("a", F.explode("items").alias("b")).where("a < b").groupBy("a", "b").agg(F.count(F.lit(1)).alias("support")).select(F.array("a", "b").alias("itemset"), "support")
        drawn = pick(pairs, max(0, k - n_items), eps * shares[1] / 2, "pairs", noise)
        bases = cliques(items, drawn, max_len)
    cells: dict[int, dict[int, int]] = {}
    for r in noisy_bins(tx, bases, eps * shares[2], noise).collect():
        cells.setdefault(r["basis"], {})[r["mask"]] = r["noisy"]
    votes: dict[tuple[int, ...], list[tuple[float, float]]] = {}
    for b, own in enumerate(bases):
        # sums over supersets of each mask, one item at a time
        total = [cells[b][m] for m in range(1 << len(own))]
        for bit in range(len(own)):
            for m in range(1 << len(own)):
                if not m >> bit & 1:
                    total[m] += total[m | 1 << bit]
        for m in range(1, 1 << len(own)):
            itemset = tuple(x for i, x in enumerate(own) if m >> i & 1)
            if max_size is None or len(itemset) <= max_size:
                votes.setdefault(itemset, []).append((float(total[m]), 1.0 / (1 << (len(own) - len(itemset)))))
    best = sorted(((-sum(v * w for v, w in x) / sum(w for _, w in x), len(s), s) for s, x in votes.items()))[:k]
    return spark.createDataFrame([(n, list(s), -v) for v, n, s in best], RESULT)
