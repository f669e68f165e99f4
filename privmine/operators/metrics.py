"""Accuracy against the exact answer, usefulness over runs, and what a cut loses."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from privmine.operators.support import count_supports


def score(reported: DataFrame, exact: DataFrame, by_size: bool = False) -> DataFrame:
    """precision, recall and f of ``reported`` (itemset) against ``exact`` (itemset); -1 is all sizes.

    Nothing reported: precision 0. Both empty: all 1.
    """
    both = reported.select("itemset", F.lit(1).alias("r")).join(exact.select("itemset", F.lit(1).alias("e")), "itemset", "full_outer")
    both = both.select(F.size("itemset").alias("size"), F.coalesce("r", F.lit(0)).alias("r"), F.coalesce("e", F.lit(0)).alias("e"))
    sums = [F.sum(F.col("r") * F.col("e")).alias("hits"), F.sum("r").alias("out"), F.sum("e").alias("truth")]
    grouped = both.rollup("size").agg(*sums) if by_size else both.agg(*sums).withColumn("size", F.lit(None).cast("int"))
    counts = grouped.select(F.coalesce("size", F.lit(-1)).alias("size"), *[F.coalesce(c, F.lit(0)).alias(c) for c in ("hits", "out", "truth")])
    share = lambda a, b, none: F.when(b > 0, a / b).otherwise(F.when(none, 1.0).otherwise(0.0))
    empty = (F.col("out") == 0) & (F.col("truth") == 0)
    return counts.select(
        "size", "hits", "out", "truth",
        share(F.col("hits"), F.col("out"), empty).alias("precision"),
        share(F.col("hits"), F.col("truth"), empty).alias("recall"),
        share(2 * F.col("hits"), F.col("out") + F.col("truth"), empty).alias("f"),
    )


def repeat(run, seeds: int = 10, by: tuple[str, ...] = ("size",)) -> DataFrame:
    """``run(seed)`` gives scores; mean and deviation of each over the seeds. Each run is written out as it ends."""
    every = None
    for seed in range(seeds):
        one = run(seed)
        every = one if every is None else every.unionByName(one)
    return every.groupBy(*by).agg(*[F.round(f(c), 6).alias(c + n) for c in ("precision", "recall", "f") for n, f in (("", F.avg), ("_sd", F.stddev_pop))])


def compare(scores: DataFrame, base: str) -> DataFrame:
    """(workload, method, f, gain): f over that of the method ``base`` on the same workload."""
    other = scores.where(F.col("method") == base).select("workload", F.col("f").alias("base_f"))
    return scores.join(other, "workload").select("workload", "method", "f", F.when(F.col("base_f") > 0, F.col("f") / F.col("base_f")).alias("gain"))


def delta_approx(reported: DataFrame, supports: DataFrame, minsup: float, delta: float) -> DataFrame:
    """(missing, spurious, ok): itemsets that had to be reported and are not, and the reverse.

    ``supports`` (itemset, support) lists at least all itemsets above (1 - delta) * minsup.
    """
    missing = supports.where(F.col("support") > (1 + delta) * minsup).join(reported.select("itemset"), "itemset", "left_anti").agg(F.count(F.lit(1)).alias("missing"))
    allowed = supports.where(F.col("support") >= (1 - delta) * minsup).select("itemset")
    spurious = reported.select("itemset").join(allowed, "itemset", "left_anti").agg(F.count(F.lit(1)).alias("spurious"))
    return missing.crossJoin(spurious).withColumn("ok", (F.col("missing") == 0) & (F.col("spurious") == 0))


def usefulness(runs: DataFrame, eta: float) -> DataFrame:
    """(share, useful): share of the runs (ok) that are approximate, and whether it is 1 - eta at least."""
    return runs.agg(F.avg(F.col("ok").cast("double")).alias("share")).withColumn("useful", F.col("share") >= 1 - eta)


def cut_loss(tx: DataFrame, cut: DataFrame, itemsets: DataFrame, size: int) -> DataFrame:
    """(before, after): summed supports of the itemsets of one size."""
    of = lambda rows, name: count_supports(rows, itemsets, size).agg(F.coalesce(F.sum("support"), F.lit(0)).alias(name))
    return of(tx, "before").crossJoin(of(cut, "after"))
