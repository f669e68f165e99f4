"""Exact miners: ground truth, and what runs on published data."""

from __future__ import annotations

from weakref import WeakKeyDictionary

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from privmine.operators.candidates import generate, next_candidates
from privmine.operators.support import count_by_tree, count_supports
from privmine.session import cut_lineage

LEVEL = "size int, itemset array<int>, support long"


def singletons(tx: DataFrame) -> DataFrame:
    return tx.select(F.explode("items").alias("x")).groupBy("x").agg(F.count(F.lit(1)).alias("support")).select(F.array("x").alias("itemset"), "support")


def passes(minsup: float, strict: bool):
    return F.col("support") > minsup if strict else F.col("support") >= minsup


#: Itemsets of a level up to which it is kept on the driver, as are the candidates made of it.
DRIVER_ROWS = 20_000
#: Exact supports that were counted on a cached database: {size: {itemset: support}}. They go with the database.
KNOWN: WeakKeyDictionary = WeakKeyDictionary()


def counted(tx: DataFrame, size: int, wanted: list[tuple[int, ...]] | None, known: dict) -> dict | None:
    """Supports of the ``wanted`` itemsets of a size (None: all single items). None if there are too many items.

    What ``known`` has is not counted again; one job counts the rest.
    """
    if wanted is None:
        if not known.get(size):
            rows = singletons(tx).limit(DRIVER_ROWS + 1).collect()
            if len(rows) > DRIVER_ROWS:
                return None
            known[size] = {tuple(r["itemset"]): r["support"] for r in rows}  # at once: runs beside this one may look
        return known[size]
    have = known.setdefault(size, {})
    if new := [c for c in wanted if c not in have]:
        found = {tuple(r["itemset"]): r["support"] for r in count_by_tree(tx, new).collect()}
        have.update((c, found.get(c, 0)) for c in new)
    return {c: have[c] for c in wanted}


def levels_on_driver(tx: DataFrame, minsup: float, max_size: int | None, strict: bool, max_candidates: int) -> list[tuple] | None:
    """Rows (size, itemset, support) of all frequent itemsets; None if a level has too many for the driver."""
    known = KNOWN.setdefault(tx, {}) if tx.is_cached else {}
    out, size, wanted = [], 1, None
    while True:
        every = counted(tx, size, wanted, known)
        if every is None:
            return None
        level = {c: n for c, n in every.items() if n and (n > minsup if strict else n >= minsup)}
        if len(level) > DRIVER_ROWS:
            return None
        out += [(size, list(c), n) for c, n in level.items()]
        size += 1
        if not level or max_size is not None and size > max_size:
            return out
        wanted = [c for c, _ in generate(level, size)]
        if len(wanted) > max_candidates:
            raise ValueError(f"{len(wanted)} candidates of size {size}: raise minsup or max_candidates")
        if not wanted:
            return out


def exact_levelwise(tx: DataFrame, minsup: float, max_size: int | None = None, strict: bool = True, max_candidates: int = 500_000, strategy: str = "auto") -> DataFrame:
    """(size, itemset, support) of all frequent itemsets, level by level.

    Levels of up to ``DRIVER_ROWS`` itemsets take one job each, and their candidates are made on the driver. If one
    has more, or a ``strategy`` is given, all are made by joins and written as they are made.
    Without ``max_size`` it goes on until a level is empty.
    """
    if strategy == "auto" and (rows := levels_on_driver(tx, minsup, max_size, strict, max_candidates)) is not None:
        return tx.sparkSession.createDataFrame(rows, LEVEL)
    out = tx.sparkSession.createDataFrame([], LEVEL)
    level = cut_lineage(singletons(tx).where(passes(minsup, strict)))
    size = 1
    while not level.isEmpty():
        out = out.unionByName(level.select(F.lit(size).alias("size"), "itemset", "support"))
        size += 1
        if max_size is not None and size > max_size:
            break
        candidates = cut_lineage(next_candidates(level, size))
        if (n := candidates.count()) > max_candidates:
            raise ValueError(f"{n} candidates of size {size}: raise minsup or max_candidates")
        if not n:
            break
        level = cut_lineage(count_supports(tx, candidates, size, strategy).where(passes(minsup, strict)))
    return out


def exact_fpgrowth(tx: DataFrame, minsup: float, n: int) -> DataFrame:
    """(size, itemset, support) with support of ceil(minsup) or more, by pattern growth."""
    from pyspark.ml.fpm import FPGrowth

    found = FPGrowth(itemsCol="items", minSupport=minsup / n).fit(tx.select("items")).freqItemsets
    return found.select(F.size("items").alias("size"), F.array_sort("items").alias("itemset"), F.col("freq").alias("support"))


def exact_topk(tx: DataFrame, k: int, size: int | None = None, max_size: int | None = None) -> DataFrame:
    """The ``k`` best itemsets (ties to the smaller itemset), of one size or of all (up to ``max_size``, if given).

    The threshold falls by halves until enough itemsets pass it; whatever passes holds the best.
    """
    known = KNOWN.get(tx, {}).get(1)
    threshold = float(max(known.values()) if known else singletons(tx).agg(F.max("support")).first()[0] or 0)
    while True:
        threshold = threshold / 2 if threshold > 2 else 1.0
        rows = levels_on_driver(tx, threshold, size or max_size, False, 500_000)
        if rows is not None:
            rows = [r for r in rows if size is None or r[0] == size]
            if threshold <= 1 or len(rows) >= k:
                return tx.sparkSession.createDataFrame(sorted(rows, key=lambda r: (-r[2], r[0], r[1]))[:k], LEVEL)
            continue
        found = exact_levelwise(tx, threshold, size or max_size, strict=False)
        found = found.where(F.col("size") == size) if size else found
        found = cut_lineage(found)
        if threshold <= 1 or found.count() >= k:
            return found.orderBy(F.desc("support"), "size", "itemset").limit(k)


def max_support_profile(tx: DataFrame, floor: float, max_size: int) -> DataFrame:
    """(size, best): the largest support of an itemset of each size that passes ``floor``."""
    return exact_levelwise(tx, floor, max_size, strict=False).groupBy("size").agg(F.max("support").alias("best"))
