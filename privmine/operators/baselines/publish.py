"""Publish a sanitised database, then mine it exactly.

Items are leaves of a public tree. Transactions are grouped by the tree nodes that their items lie under,
level by level from the root; a group goes on only while its noisy count passes a multiple of the noise
scale. Groups that reach the leaves are published, as many rows of each as its noisy count says.

Groups without rows get noise, too, or else each published group would prove a row. There are far too many
to list, so it is drawn how many of them pass under each parent, and then which. Under a parent with many
possible groups the threshold rises so that less than one empty group is expected to pass.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from privmine.functions.noise import NoiseSource
from privmine.operators.exact import exact_levelwise
from privmine.plans.budget import BudgetLedger
from privmine.session import cut_lineage


def children(nodes: list[int], width: int, n_items: int, fanout: int) -> list[list[int]]:
    """Under each node (of ``fanout`` times ``width`` items) the numbers of its children that hold items."""
    return [[c for c in range(x * fanout, (x + 1) * fanout) if c * width < n_items] for x in nodes]


def threshold(cells: int, share: float, multiple: float) -> float:
    return max(multiple * math.sqrt(2) / share, math.log(max(cells, 1)) / share)


def mean_passing(empty: int, least: int, share: float) -> float:
    """How many of ``empty`` groups pass ``least`` on average, in logarithms: their number may exceed every float.

    A binomial number takes 63 bits; with more groups than that, its mean is what counts.
    """
    return math.exp(math.log(empty) - share * least) / (1 + math.exp(-share))


def phantoms(parents: DataFrame, width: int, n_items: int, fanout: int, share: float, multiple: float, noise: NoiseSource, stage: str) -> DataFrame:
    """(cell, n): groups without rows that pass, with their noise. ``parents`` (parent, occupied) has the number of groups with rows."""
    a = math.exp(-share)

    def run(batches):
        for batch in batches:
            out: dict[str, int] = {}
            for parent, occupied in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                below = children([int(x) for x in parent.split(",")], width, n_items, fanout)
                cells = math.prod(2 ** len(c) - 1 for c in below)
                least = math.ceil(threshold(cells, share, multiple))
                rng = np.random.default_rng(int(noise.unit(stage, parent, "empty") * (1 << 52)))
                chance, empty = a**least / (1 + a), max(cells - occupied, 0)
                for _ in range(rng.binomial(empty, chance) if empty < 1 << 62 else rng.poisson(mean_passing(empty, least, share))):
                    picked = []
                    for own in below:
                        mask = int(rng.integers(1, 2 ** len(own)))
                        picked += [c for k, c in enumerate(own) if mask >> k & 1]
                    out[",".join(map(str, picked))] = least + int(rng.geometric(1 - a)) - 1
            yield pa.RecordBatch.from_arrays([pa.array(list(out), pa.string()), pa.array(list(out.values()), pa.int64())], names=["cell", "n"])

    return parents.select("parent", "occupied").mapInArrow(run, "cell string, n long")


def published(tx: DataFrame, n_items: int, eps: float, noise: NoiseSource, fanout: int = 10, multiple: float = 2.0, empties: bool = True, ledger: BudgetLedger | None = None) -> DataFrame:
    """(items, n): leaf itemsets with their noisy number of rows. One group a row and level, so level shares add.

    Without ``empties`` only groups with rows are looked at and all thresholds are the multiple: the part that
    other engines can check, and not private.
    """
    noise = noise.for_release()
    ledger = ledger or BudgetLedger(eps)
    depth = max(1, math.ceil(math.log(max(n_items, 2), fanout) - 1e-9))
    empties = empties and noise.kind != "none"
    text = lambda items: F.array_join(F.transform(items, lambda x: x.cast("string")), ",")
    at = lambda width: F.array_distinct(F.transform("items", lambda x: F.floor(x / F.lit(width))))
    rows = tx.where(F.size("items") > 0).select("tid", "items").withColumn("parent", F.lit("0"))
    bare = tx.sparkSession.createDataFrame([], "parent string, occupied long")  # empty groups that have passed
    for level in range(1, depth + 1):
        share = eps if depth == 1 else eps / 2 if level == depth else eps / 2 / (depth - 1)
        ledger.spend(f"publish{level}", share)
        width = fanout ** (depth - level)
        rows = rows.withColumn("cell", text(at(width)))
        counts = rows.groupBy("parent", "cell").agg(F.count(F.lit(1)).alias("cnt"), F.first("items").alias("any"))
        noisy = counts.withColumn("n", F.col("cnt") + noise.geometric(share, f"publish{level}", F.col("cell")))
        if empties:
            sizes = F.transform(F.split("parent", ","), lambda x: F.least(F.lit(fanout), F.ceil((F.lit(float(n_items)) - x.cast("double") * (fanout * width)) / width)))
            log_cells = F.aggregate(sizes, F.lit(0.0), lambda acc, c: acc + F.log(F.pow(F.lit(2.0), c) - 1))
            least = F.greatest(F.lit(multiple * math.sqrt(2) / share), log_cells / F.lit(share))
        else:
            least = F.lit(multiple * math.sqrt(2) / share)
        noisy = cut_lineage(noisy.withColumn("passes", F.col("n") >= F.ceil(least) if empties else F.col("n") >= least))
        passing = noisy.where("passes")
        leaves = passing.select(F.col("any").alias("items"), "n")  # all rows of a leaf cell have these items
        if empties:
            parents = noisy.groupBy("parent").agg(F.count(F.lit(1)).alias("occupied"))
            parents = parents.unionByName(bare.join(parents, "parent", "left_anti"))
            drawn = phantoms(parents, width, n_items, fanout, share, multiple, noise, f"empty{level}")
            drawn = cut_lineage(drawn.join(noisy.select("cell"), "cell", "left_anti").dropDuplicates(["cell"]))
            bare = drawn.select(F.col("cell").alias("parent"), F.lit(0).cast("long").alias("occupied"))
            leaves = leaves.unionByName(drawn.select(F.split("cell", ",").cast("array<int>").alias("items"), "n"))
        if level == depth:
            return leaves
        rows = rows.join(passing.select("cell"), "cell", "left_semi").select("tid", "items", F.col("cell").alias("parent"))
    raise AssertionError


def publish_then_mine(tx: DataFrame, n_items: int, minsup: float, eps: float, noise: NoiseSource, fanout: int = 10, max_size: int | None = None, empties: bool = True) -> tuple[DataFrame, int]:
    """Frequent itemsets of the published database, and its number of rows."""
    cells = published(tx, n_items, eps, noise, fanout, empties=empties)
    rows = cut_lineage(cells.withColumn("copy", F.explode(F.expr("sequence(1L, n)"))).select(F.monotonically_increasing_id().alias("tid"), "items"))
    return exact_levelwise(rows, minsup, max_size), rows.count()
