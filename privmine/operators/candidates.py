"""Candidates of a level and their scores, from the level before alone."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def alphabet_candidates(letters: DataFrame) -> DataFrame:
    """Every letter is a candidate of the first level, seen or not."""
    return letters.select(F.array("item_id").alias("itemset"))


def dropped(itemset, size: int):
    """The ``size`` subsets that lack one item."""
    return F.array(*[F.concat(F.slice(itemset, 1, k), F.slice(itemset, k + 2, size)) for k in range(size)])


#: Parts into which pairs of single items are dealt: they have no prefix in common that would deal them.
PARTS = 64


def next_candidates(previous: DataFrame, size: int) -> DataFrame:
    """Itemsets of ``size`` all of whose subsets of one item less are in ``previous`` (itemset)."""
    if size == 2:
        left = previous.select(F.element_at("itemset", 1).alias("a")).withColumn("part", F.pmod(F.xxhash64("a"), F.lit(PARTS)))
        right = previous.select(F.element_at("itemset", 1).alias("b"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(PARTS - 1).cast("long"))).alias("part"))
        return left.join(right, "part").where("a < b").select(F.array("a", "b").alias("itemset"))
    prefix, last = F.slice("itemset", 1, size - 2), F.element_at("itemset", size - 1)
    left = previous.select(prefix.alias("prefix"), last.alias("a"), F.col("itemset").alias("head"))
    right = previous.select(prefix.alias("prefix"), last.alias("b"))
    joined = left.join(right, "prefix").where("a < b").select(F.concat("head", F.array("b")).alias("itemset"))
    parts = joined.select("itemset", F.explode(dropped(F.col("itemset"), size)).alias("part"))
    known = parts.join(previous.select(F.col("itemset").alias("part")), "part", "left_semi")
    return known.groupBy("itemset").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") == size).select("itemset")


def score_candidates(candidates: DataFrame, previous: DataFrame, size: int) -> DataFrame:
    """(itemset, score): the sum of the noisy supports of its subsets of one item less."""
    parts = candidates.select("itemset", F.explode(dropped(F.col("itemset"), size)).alias("part"))
    known = previous.select(F.col("itemset").alias("part"), "noisy")
    return parts.join(known, "part").groupBy("itemset").agg(F.sum("noisy").alias("score"))


def generate(previous: dict[tuple[int, ...], int], size: int) -> list[tuple[tuple[int, ...], int]]:
    """Candidates with scores from noisy supports that are on the driver already; sorted."""
    by_prefix: dict[tuple[int, ...], list[int]] = {}
    for itemset in sorted(previous):
        by_prefix.setdefault(itemset[:-1], []).append(itemset[-1])
    out = []
    for prefix, lasts in by_prefix.items():
        for i, a in enumerate(lasts):
            for b in lasts[i + 1 :]:
                whole = (*prefix, a, b)
                parts = [previous.get(whole[:k] + whole[k + 1 :]) for k in range(size)]
                if None not in parts:
                    out.append((whole, sum(parts)))
    return sorted(out)
