"""Counting how many transactions hold each itemset."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from privmine.functions.noise import NoiseSource

#: Candidates up to which they are broadcast.
BROADCAST_ROWS = 500_000


def key_of(itemset) -> Column:
    return F.array_join(F.transform(itemset, lambda x: x.cast("string")), "|")


def subsets(items: Column, size: int) -> Column:
    """All subsets of ``size`` up to three, in lexical order, as arrays."""
    n = F.size(items)
    after = lambda i: F.filter(F.sequence(F.lit(1), F.greatest(n, F.lit(1))), lambda j: (j > i) & (j <= n))
    at = lambda i: F.element_at(items, i)
    every = F.filter(F.sequence(F.lit(1), F.greatest(n, F.lit(1))), lambda i: i <= n)
    if size == 1:
        return F.transform(items, lambda x: F.array(x))
    if size == 2:
        return F.flatten(F.transform(every, lambda i: F.transform(after(i), lambda j: F.array(at(i), at(j)))))
    return F.flatten(F.flatten(F.transform(every, lambda i: F.transform(after(i), lambda j: F.transform(after(j), lambda k: F.array(at(i), at(j), at(k)))))))


class Tree:
    """Candidates of one size as nested dictionaries, for single rows."""

    def __init__(self, candidates: list[tuple[int, ...]]):
        self.root: dict = {}
        for k, c in enumerate(candidates):
            node = self.root
            for x in c[:-1]:
                node = node.setdefault(x, {})
            node[c[-1]] = k
        self.size = len(candidates[0]) if candidates else 0

    def found(self, row: list[int], node: dict | None = None, depth: int = 1, start: int = 0):
        node = self.root if node is None else node
        for at in range(start, len(row) - (self.size - depth)):
            below = node.get(row[at])
            if below is None:
                continue
            if depth == self.size:
                yield below
            else:
                yield from self.found(row, below, depth + 1, at + 1)


#: Partial matches that a slice of rows may have at once.
MATCHES = 1 << 21


class Levels:
    """The same tree in arrays, looked up for many rows at once.

    A node is the rank of its prefix among those of its length; ``codes[depth]`` has, ascending, the number
    ``parent * width + item`` of each node. Small tables are spread out, so that a look-up is one access.
    """

    def __init__(self, candidates: list[tuple[int, ...]]):
        self.size = len(candidates[0])
        self.items, number = np.unique(np.array(candidates, np.int64), return_inverse=True)
        self.width, number = len(self.items), number.reshape(-1, self.size)
        self.codes: list[np.ndarray] = []
        self.spread: list[np.ndarray | None] = []
        node, parents = np.zeros(len(candidates), np.int64), 1
        for depth in range(self.size):
            codes, node = np.unique(node * self.width + number[:, depth], return_inverse=True)
            spread = None
            if parents * self.width <= MATCHES:
                spread = np.full(parents * self.width, -1, np.int64)
                spread[codes] = np.arange(len(codes))
            self.codes.append(codes)
            self.spread.append(spread)
            parents = len(codes)
        self.node_of = node  # of each candidate

    def below(self, depth: int, code: np.ndarray) -> np.ndarray:
        """The node of each code, -1 where there is none."""
        if self.spread[depth] is not None:
            return self.spread[depth][code]
        at = np.minimum(np.searchsorted(self.codes[depth], code), len(self.codes[depth]) - 1)
        return np.where(self.codes[depth][at] == code, at, -1)

    def count(self, lists: pa.Array, total: np.ndarray) -> None:
        """Adds to ``total`` how many of the rows hold each node of the last depth. Rows are ascending and distinct."""
        row, item = useful_items(lists, self.items)
        lengths = np.bincount(row, minlength=len(lists))
        # a row meets a node of the depth before the last once at most
        most = np.minimum(np.cumprod([np.maximum(lengths - k, 0) / (k + 1) for k in range(self.size - 1)], axis=0)[-1], len(self.codes[-2])) if self.size > 2 else np.zeros(len(lengths))
        part = (np.cumsum(most) // MATCHES).astype(np.int64)
        ends = np.cumsum(lengths)
        for begin, end in zip(*(np.searchsorted(part, np.unique(part), side) for side in ("left", "right"))):
            low = ends[begin] - lengths[begin]
            self.walk(item[low : ends[end - 1]], (ends[row[low : ends[end - 1]]] - low), total)

    def walk(self, item: np.ndarray, end: np.ndarray, total: np.ndarray) -> None:
        """The same for item numbers ``item``, each with the place at which its row ends."""
        node = self.below(0, item)
        at = np.flatnonzero(node >= 0)
        node = node[at]
        if self.size == 1:
            total += np.bincount(node, minlength=len(total))
        for depth in range(1, self.size):
            places, nodes, ahead = [at[:0]], [node[:0]], 0
            while True:
                ahead += 1
                more = at + ahead < end[at]
                at, node = at[more], node[more]
                if not len(at):
                    break
                hit = self.below(depth, node * self.width + item[at + ahead])
                found = hit >= 0
                if depth == self.size - 1:
                    total += np.bincount(hit[found], minlength=len(total))
                else:
                    places.append(at[found] + ahead)
                    nodes.append(hit[found])
            at, node = np.concatenate(places), np.concatenate(nodes)


def useful_items(lists: pa.Array, items: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(row, number in ``items``) of the elements of a list column that are among the ascending ``items``."""
    row = np.repeat(np.arange(len(lists)), lists.value_lengths().fill_null(0).to_numpy(zero_copy_only=False))
    value = lists.flatten().fill_null(-1).to_numpy(zero_copy_only=False)
    at = np.minimum(np.searchsorted(items, value), len(items) - 1)
    some = items[at] == value
    return row[some], at[some]


def count_by_tree(tx: DataFrame, candidates: list[tuple[int, ...]]) -> DataFrame:
    """(itemset, support) of candidates that occur. A task sends one number a candidate, however many rows it has."""

    def run(batches):
        tree = Levels(candidates)
        total = np.zeros(len(tree.codes[-1]), np.int64)
        for part in batches:
            tree.count(part.column(0), total)
        counts = total[tree.node_of]
        some = np.flatnonzero(counts)
        yield pa.RecordBatch.from_arrays([pa.array([list(candidates[k]) for k in some], pa.list_(pa.int32())), pa.array(counts[some])], names=["itemset", "n"])

    if not candidates:
        return tx.sparkSession.createDataFrame([], "itemset array<int>, support long")
    return tx.select("items").mapInArrow(run, "itemset array<int>, n long").groupBy("itemset").agg(F.sum("n").alias("support"))


def count_by_bitmap(tx: DataFrame, candidates: list[tuple[int, ...]]) -> DataFrame:
    """Vertical: a bitmap of row numbers for each item and block of rows, then an AND for each candidate."""

    def run(group: pa.Table) -> pa.Table:
        maps = {x: np.unpackbits(np.frombuffer(b, np.uint8)) for x, b in zip(group.column("item").to_pylist(), group.column("bits").to_pylist())}
        counts = []
        for c in candidates:
            own = [maps.get(x) for x in c]
            counts.append(0 if any(b is None for b in own) else int(np.bitwise_and.reduce(own).sum()))
        some = [k for k, n in enumerate(counts) if n]
        return pa.table({"itemset": pa.array([list(candidates[k]) for k in some], pa.list_(pa.int32())), "n": pa.array([counts[k] for k in some], pa.int64())})

    numbered = tx.withColumn("_n", F.monotonically_increasing_id())
    cells = numbered.select(F.explode("items").alias("item"), F.bitmap_bucket_number("_n").alias("block"), F.bitmap_bit_position("_n").alias("bit"))
    bitmaps = cells.groupBy("block", "item").agg(F.bitmap_construct_agg("bit").alias("bits"))
    return bitmaps.groupBy("block").applyInArrow(run, "itemset array<int>, n long").groupBy("itemset").agg(F.sum("n").alias("support"))


def count_by_join(tx: DataFrame, candidates: DataFrame, size: int, broadcast: bool) -> DataFrame:
    """Subsets of the rows (three items at most), looked up by a join."""
    wanted = candidates.select(key_of("itemset").alias("key"), F.col("itemset").alias("_set"))
    rows = tx.select(F.explode(subsets(F.col("items"), size)).alias("sub")).select(key_of("sub").alias("key"))
    counts = rows.join(F.broadcast(wanted) if broadcast else wanted.hint("merge"), "key").groupBy("key", "_set").agg(F.count(F.lit(1)).alias("support"))
    return counts.select(F.col("_set").alias("itemset"), "support")


def count_by_containment(tx: DataFrame, candidates: DataFrame) -> DataFrame:
    """Every candidate against every row: for a handful of candidates."""
    pairs = tx.select("items").join(F.broadcast(candidates.select("itemset")), F.expr("size(array_except(itemset, items)) = 0"))
    return pairs.groupBy("itemset").agg(F.count(F.lit(1)).alias("support"))


def count_supports(tx: DataFrame, candidates: DataFrame, size: int, strategy: str = "auto") -> DataFrame:
    """(itemset, support) of the candidates that occur.

    ``auto``: single items by a broadcast join, larger ones by the tree; up to three items a join by sort where
    the candidates are too many to broadcast.
    """
    if strategy == "auto":
        many = candidates.limit(BROADCAST_ROWS + 1).count()
        strategy = "shuffle" if many > BROADCAST_ROWS and size <= 3 else "probe" if size == 1 else "tree"
    if strategy in ("probe", "shuffle"):
        return count_by_join(tx, candidates, size, strategy == "probe")
    if strategy == "contain":
        return count_by_containment(tx, candidates)
    known = sorted(tuple(r["itemset"]) for r in candidates.select("itemset").collect())
    return count_by_tree(tx, known) if strategy == "tree" else count_by_bitmap(tx, known)


def zero_filled(candidates: DataFrame, counts: DataFrame) -> DataFrame:
    """(itemset, support) of every candidate."""
    return candidates.select("itemset").join(counts, "itemset", "left").select("itemset", F.coalesce("support", F.lit(0)).cast("long").alias("support"))


def release_counts(candidates: DataFrame, counts: DataFrame, rate: float, stage: str, noise: NoiseSource) -> DataFrame:
    """(itemset, noisy): noise on every candidate, zero counts included, in the projection that completes the count."""
    return zero_filled(candidates, counts).select("itemset", (F.col("support") + noise.geometric(rate, stage, key_of("itemset"))).alias("noisy"))


def release_lazily(n_letters: int, counts: DataFrame, rate: float, cutoff: int, stage: str, noise: NoiseSource, most: int) -> DataFrame:
    """(itemset, noisy) of the single items that pass ``cutoff`` (above 0), without touching those that no row has.

    How many of them pass is binomial; which ones is drawn among the numbers 0 to ``n_letters`` - 1, and their
    noise is what a geometric law leaves above the cutoff. The same law as noise on every item.
    """
    seen = counts.select("itemset", (F.col("support") + noise.geometric(rate, stage, key_of("itemset"))).alias("noisy")).where(F.col("noisy") >= F.lit(cutoff))
    if noise.kind == "none":
        return seen
    spark = counts.sparkSession
    wanted = sparse_zero_cells(n_letters - counts.count(), rate, cutoff, noise.unit(stage, "zero", "n"))
    if wanted > most:
        raise ValueError(f"{wanted} items without rows pass {cutoff}")
    rng, found = np.random.default_rng(int(noise.unit(stage, "zero", "which") * (1 << 52))), {}
    while len(found) < wanted:
        drawn = sorted({int(x) for x in rng.integers(0, n_letters, 2 * wanted + 10)} - set(found))
        frame = spark.createDataFrame([([x],) for x in drawn], "itemset array<int>")
        new = [r["itemset"][0] for r in frame.join(counts.select("itemset"), "itemset", "left_anti").collect()]
        for x in rng.permutation(sorted(new))[: wanted - len(found)]:
            found[int(x)] = cutoff + int(rng.geometric(1 - np.exp(-rate))) - 1
    return seen.unionByName(spark.createDataFrame([([x], n) for x, n in found.items()], "itemset array<int>, noisy long"))


def sparse_zero_cells(n_zero: int, rate: float, cutoff: int, unit) -> int:
    """How many of ``n_zero`` cells without rows pass ``cutoff`` (above 0): binomial, drawn without touching each cell."""
    a = np.exp(-rate)
    chance = a**cutoff / (1 + a)
    rng = np.random.default_rng(int(unit * (1 << 52)))
    return int(rng.binomial(n_zero, chance))
