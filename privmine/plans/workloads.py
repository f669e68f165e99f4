"""The experiments, on databases made of the given tables.

Each returns (workload, db, method, param, size, precision, recall, f) and the deviations of the last three
over ``seeds`` runs; size -1 is all sizes.
"""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from dataclasses import replace
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from privmine.functions.noise import NoiseSource
from privmine.operators import exact, metrics, miner, transactions
from privmine.operators.baselines.basis import topk_basis
from privmine.operators.baselines.fixed_size import topk_fixed_size
from privmine.operators.baselines.publish import publish_then_mine
from privmine.operators.histogram import cardinality_histogram
from privmine.plans.config import MinerConfig
from privmine.session import cut_lineage

CARD_MAX = {"order_brand": 15, "order_type": 6, "order_supp": 15, "order_part": 15, "cust_brand": 25, "cust_part": 100, "doc_bench_en": 250}

#: Rows as long as these need a cap far below what covers most of them: noise grows with its square on pairs.
CAPS = {"doc_bench_en": 10}

#: Transactions of a part.
PART_ROWS = 50_000


class Bench:
    """A database with what its experiments share."""

    def __init__(self, spark: SparkSession, sf_dir: str, db: str):
        self.db = db
        tx, letters = transactions.standin(spark, sf_dir, db)
        rows, self.letters = tx.cache(), letters.cache()
        self.n, self.n_items = rows.count(), self.letters.count()
        # every run starts tasks on all parts again, so there are as many as the rows need
        self.tx = rows.coalesce(max(spark.sparkContext.defaultParallelism, -(-self.n // PART_ROWS))).cache()
        self.tx.count()
        rows.unpersist()
        self.card_max = CARD_MAX.get(db, 64)

    def truth(self, minsup: float, max_size: int) -> DataFrame:
        return exact.exact_levelwise(self.tx, minsup, max_size).cache()

    def config(self, seed: int, **more) -> MinerConfig:
        return MinerConfig(**{"card_max": self.card_max, "cap": CAPS.get(self.db), "noise": NoiseSource("keyed", str(seed))} | more)


KEYS = ("workload", "db", "method", "param", "size")


#: Runs at a time: most of their jobs are short, and one alone leaves cores idle while the driver plans.
RUNS = 4


def over(seeds: int, run) -> DataFrame:
    """``run(seed)`` gives functions, each of which makes a list of scores; their means and deviations.

    Runs know nothing of each other, so some of them go side by side. Each seed is written out as its runs end.
    """
    with ThreadPoolExecutor(RUNS) as pool:
        started = [[pool.submit(job) for job in run(seed)] for seed in range(seeds)]
        try:
            return metrics.repeat(lambda seed: cut_lineage(union([score for job in started[seed] for score in job.result()])), seeds, KEYS)
        finally:
            pool.shutdown(cancel_futures=True)


def union(frames: list[DataFrame]) -> DataFrame:
    every = frames[0]
    for f in frames[1:]:
        every = every.unionByName(f)
    return every


def tagged(score: DataFrame, workload: str, db: str, method: str, param: str) -> DataFrame:
    return score.select(F.lit(workload).alias("workload"), F.lit(db).alias("db"), F.lit(method).alias("method"), F.lit(str(param)).alias("param"), "size", "precision", "recall", "f")


def cardinality(spark, sf_dir, dbs=("order_brand", "order_supp")) -> DataFrame:
    """Lengths of transactions."""
    out = None
    for db in dbs:
        one = cardinality_histogram(transactions.standin(spark, sf_dir, db)[0], 15).select(F.lit(db).alias("db"), "card", "cnt")
        out = one if out is None else out.unionByName(one)
    return out


def threshold_sweep(spark, sf_dir, db="order_type", rels=(0.10, 0.05, 0.02), max_size=3, seeds=10) -> DataFrame:
    """The full miner against basis sets at the true k."""
    b = Bench(spark, sf_dir, db)
    truths = {rel: b.truth(rel * b.n, max_size) for rel in rels}
    ks = {rel: truth.count() for rel, truth in truths.items()}

    def run(seed):
        for rel, truth in truths.items():
            cfg = b.config(seed, rel_minsup=rel, max_size=max_size)
            yield partial(lambda cfg, truth, rel: [tagged(metrics.score(miner.mine_private(b.tx, b.letters, cfg).reported, truth), "threshold", db, "miner", rel)], cfg, truth, rel)
            yield partial(lambda cfg, truth, rel: [tagged(metrics.score(topk_basis(b.tx, ks[rel], 1.0, cfg.noise, max_size=max_size), truth), "threshold", db, "basis", rel)], cfg, truth, rel)

    return over(seeds, run)


def topk_sweep(spark, sf_dir, db="order_type", ks=(10, 25, 50, 100, 200), max_size=3, seeds=10) -> DataFrame:
    """Top-k by a noisy threshold against basis sets."""
    b = Bench(spark, sf_dir, db)
    truths = {k: exact.exact_topk(b.tx, k, max_size=max_size).cache() for k in ks}

    def run(seed):
        for k, truth in truths.items():
            cfg = b.config(seed, max_size=max_size)
            yield partial(lambda cfg, truth, k: [tagged(metrics.score(miner.mine_topk(b.tx, b.letters, k, cfg).itemsets, truth), "topk", db, "miner", k)], cfg, truth, k)
            yield partial(lambda cfg, truth, k: [tagged(metrics.score(topk_basis(b.tx, k, 1.0, cfg.noise, max_size=max_size), truth), "topk", db, "basis", k)], cfg, truth, k)

    return over(seeds, run)


def vs_publish(spark, sf_dir, db="order_brand", rel=0.02, max_size=2, fanout=5, seeds=10) -> DataFrame:
    """The miner against exact mining of a published database.

    The rows of method "rows left" have the published share of the rows in place of f.
    """
    b = Bench(spark, sf_dir, db)
    truth = b.truth(rel * b.n, max_size)

    def run(seed):
        cfg = b.config(seed, rel_minsup=rel, max_size=max_size)

        def published():
            mined, left = publish_then_mine(b.tx, b.n_items, rel * b.n, 1.0, cfg.noise, fanout, max_size)
            found = tagged(metrics.score(mined, truth), "publish", db, "published", rel)
            none = F.lit(None).cast("double")
            return [found, found.withColumns({"method": F.lit("rows left"), "precision": none, "recall": none, "f": F.lit(left / b.n)})]

        yield lambda: [tagged(metrics.score(miner.mine_private(b.tx, b.letters, cfg).reported, truth), "publish", db, "miner", rel)]
        yield published

    return over(seeds, run)


#: Which cut, made anew for each level or once, with how many thresholds.
GRID = {
    "random, one threshold": ("random", "once", "single"), "random, two": ("random", "once", "dual"),
    "random per level, one threshold": ("random", "per_level", "single"), "random per level, two": ("random", "per_level", "dual"),
    "greedy, one threshold": ("greedy", "per_level", "single"), "greedy, two": ("greedy", "per_level", "dual"),
}


def grid(b: Bench, rel: float, max_size: int, truth: DataFrame, by_size: bool, name: str):
    """The runs of a seed: every method of ``GRID``."""

    def one(cfg: MinerConfig, method: str) -> list[DataFrame]:
        return [tagged(metrics.score(miner.mine_bounded(b.tx, b.letters, max_size, cfg).reported, truth, by_size), name, b.db, method, rel)]

    def run(seed):
        for method, (how, recut, thresholds) in GRID.items():
            yield partial(one, b.config(seed, rel_minsup=rel, cut=how, recut=recut, thresholds=thresholds), method)

    return run


def ablation(spark, sf_dir, db="order_brand", rel=0.02, max_size=2, seeds=10, by_size=False, name="ablation") -> DataFrame:
    """Which of the two heuristics gains what."""
    b = Bench(spark, sf_dir, db)
    return over(seeds, grid(b, rel, max_size, b.truth(rel * b.n, max_size), by_size, name))


def pairs(spark, sf_dir, db="order_brand", rel=0.02, seeds=10) -> DataFrame:
    """Size two only, with per-size top-k at the true number of pairs."""
    b = Bench(spark, sf_dir, db)
    every = b.truth(rel * b.n, 2)
    truth = every.where("size = 2").cache()
    k = truth.count()
    mined = grid(b, rel, 2, every, True, "pairs")

    def run(seed):
        yield from mined(seed)
        yield lambda: [tagged(metrics.score(topk_fixed_size(b.tx, b.n_items, 2, k, 1.0, NoiseSource("keyed", str(seed))), truth, True), "pairs", db, "per-size top-k", rel)]

    return over(seeds, run).where("size = 2")


def cap_sweep(spark, sf_dir, db="order_part", rel=0.0025, caps=(1, 2, 3, 4, 5, 6, 8, 13), seeds=10, first_seed=1) -> DataFrame:
    """Singletons at fixed caps."""
    b = Bench(spark, sf_dir, db)
    truth = b.truth(rel * b.n, 1)

    def run(seed):
        for cap in caps:
            cfg = b.config(seed + first_seed, rel_minsup=rel, cap=cap)
            yield partial(lambda cfg, cap: [tagged(metrics.score(miner.mine_singletons(b.tx, b.letters, cfg).reported, truth), "cap", db, "singletons", f"{cap:03d}")], cfg, cap)

    return over(seeds, run)


def no_cut(spark, sf_dir, db="order_brand", rel=0.02, max_size=2, seeds=10) -> DataFrame:
    """The miner against one that adds noise without cutting."""
    b = Bench(spark, sf_dir, db)
    truth = b.truth(rel * b.n, max_size)

    def run(seed):
        cfg = b.config(seed, rel_minsup=rel)
        yield lambda: [tagged(metrics.score(miner.mine_bounded(b.tx, b.letters, max_size, cfg).reported, truth), "no cut", db, "miner", rel)]
        yield lambda: [tagged(metrics.score(miner.mine_uncut(b.tx, b.letters, max_size, cfg).reported, truth), "no cut", db, "uncut", rel)]

    return over(seeds, run)


def large_k(spark, sf_dir, db="doc_bench_en", ks=(50, 200, 1000), max_size=3, seeds=10) -> DataFrame:
    """Basis sets as k grows."""
    b = Bench(spark, sf_dir, db)
    truths = {k: exact.exact_topk(b.tx, k, max_size=max_size).cache() for k in ks}

    def run(seed):
        for k, truth in truths.items():
            yield partial(lambda truth, k: [tagged(metrics.score(topk_basis(b.tx, k, 1.0, NoiseSource("keyed", str(seed)), max_size=max_size), truth), "large k", db, "basis", k)], truth, k)

    return over(seeds, run)


def overhead(spark, sf_dir, db="order_brand", rel=0.02, max_size=2) -> tuple[float, float]:
    """Seconds of the private miner (depth given) and of the exact one."""
    import time

    b = Bench(spark, sf_dir, db)
    cfg = replace(b.config(1, rel_minsup=rel), max_size=max_size)
    begun = time.time()
    exact.exact_levelwise(b.tx, rel * b.n, max_size).count()
    middle = time.time()
    miner.mine_private(b.tx, b.letters, cfg).reported.count()
    return time.time() - middle, middle - begun
