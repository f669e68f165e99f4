"""Approximate nearest neighbours by a forest of hash prefixes.

Every tree gives each vector a long string of sign bits of random projections and keeps the strings
sorted. A query descends by binary search to its longest common prefix in each tree, and then all trees
ascend together, one bit at a time, until the rows under the prefixes that they have reached number
``share`` of the rows (and ``least`` rows at least). Those rows are compared exactly.

The rows are dealt by hash into shards of about ``SHARD_ROWS``, each with a forest of its own, so that no
value of the data decides how much a task gets. Queries visit all shards, in blocks. Every shard returns
the best ``k`` of each query, and the best of those are the result. Of rows with equal vectors the
``k + 1`` smallest ids are indexed: ties go to the smaller id, so no other can be among the ``k`` nearest.

Nearness is Euclidean distance in double precision. The planes of the projections pass through the centre
while all vectors are equally far from it; the more these lengths vary, the nearer they pass to rows picked
at random, as the angle alone then misses the distance. Vectors that are null or
zero, or hold null or non-finite components, take no part. Vectors of different dimension are never
compared. Null ids take no part. Repeated rows count once; of an id with several vectors the smallest counts.
Empty tables give no rows.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from privmine.session import cut_lineage, prepare, table

TREES = 128
BITS = 32
SHARE = 0.25
LEAST = 256
SHARD_ROWS = 8192
BLOCK_QUERIES = 8192


class Forest:
    def __init__(self, vectors: np.ndarray, trees: int = TREES, seed: int = 0):
        self.vectors = vectors
        self.centre = vectors.mean(0)
        lengths = np.sqrt(((vectors - self.centre) ** 2).sum(1))
        # how much lengths vary says how far from the centre the planes are laid
        self.off_centre = min(1.0, 2 * lengths.std() / max(lengths.mean(), 1e-300))
        rng = np.random.default_rng(seed)
        self.planes = rng.normal(size=(trees, vectors.shape[1], BITS))
        through = vectors[rng.integers(0, len(vectors), (trees, BITS))] - self.centre
        self.cuts = self.off_centre * np.einsum("tdb,tbd->tb", self.planes, through)
        strings = self.strings(vectors)
        self.order = np.argsort(strings, axis=1, kind="stable")
        self.sorted = np.take_along_axis(strings, self.order, 1)

    def strings(self, rows: np.ndarray) -> np.ndarray:
        weights = np.uint64(1) << np.arange(BITS - 1, -1, -1, dtype=np.uint64)
        return np.stack([((rows - self.centre) @ plane > cut).astype(np.uint64) @ weights for plane, cut in zip(self.planes, self.cuts)])

    def candidates(self, queries: np.ndarray, share: float, least: int):
        """For each query the rows that it reaches."""
        strings = self.strings(queries)
        n, trees = len(self.vectors), len(self.planes)
        low, high = np.zeros((BITS + 1, trees, len(queries)), np.int32), np.zeros((BITS + 1, trees, len(queries)), np.int32)
        for t in range(trees):
            for level in range(BITS + 1):
                rest = np.uint64((1 << (BITS - level)) - 1)
                low[level, t] = np.searchsorted(self.sorted[t], strings[t] & ~rest, side="left")
                high[level, t] = np.searchsorted(self.sorted[t], strings[t] | rest, side="right")
        wanted = min(n, max(least, int(share * n)))
        reached = (high - low).sum(1)
        for q in range(len(queries)):
            met = np.zeros(n, bool)
            for level in range(BITS, -1, -1):
                if reached[level, q] < wanted:
                    continue  # even without overlaps these are too few
                for t in range(trees):
                    met[self.order[t, low[level, t, q] : high[level, t, q]]] = True
                if met.sum() >= wanted:
                    break
            yield np.flatnonzero(met)

    def search(self, ids: np.ndarray, queries: np.ndarray, query_ids: np.ndarray, k: int, share: float, least: int):
        """(query id, row id, distance) of the best ``k`` of each query."""
        for own, vector, met in zip(query_ids, queries, self.candidates(queries, share, least)):
            met = met[ids[met] != own]
            distance = np.sqrt(((self.vectors[met] - vector) ** 2).sum(1))
            best = np.lexsort((ids[met], distance))[:k]
            yield int(own), ids[met][best], distance[best]


def usable(vectors: DataFrame, id_col: str, vector_col: str) -> DataFrame:
    """(id, v): v in double precision."""
    rows = vectors.select(F.col(id_col).cast("long").alias("id"), F.col(vector_col).cast("array<double>").alias("v"))
    finite = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return rows.where(F.col("id").isNotNull() & F.col("v").isNotNull() & finite & F.exists("v", lambda x: x != 0))


def one_each(rows: DataFrame) -> DataFrame:
    return rows.groupBy("id").agg(F.min("v").alias("v"))


def nearest(vectors: DataFrame, queries: DataFrame, k: int = 10, trees: int = TREES, share: float = SHARE, least: int = LEAST, id_col: str = "vec_id", vector_col: str = "embedding", shard_rows: int = SHARD_ROWS) -> DataFrame:
    """(query_id, rank, id, score): the nearest of ``vectors`` that each of ``queries`` finds, but for its own id."""
    prepare(vectors.sparkSession)
    equal = Window.partitionBy("v").orderBy("id")
    rows = cut_lineage(one_each(usable(vectors, id_col, vector_col)).withColumn("_n", F.row_number().over(equal)).where(F.col("_n") <= k + 1).drop("_n"))
    asked = one_each(usable(queries, id_col, vector_col))
    shards = max(1, math.ceil(rows.count() / shard_rows))
    blocks = max(1, math.ceil(asked.count() / BLOCK_QUERIES))
    placed = rows.select(F.pmod(F.xxhash64("id"), F.lit(shards)).cast("int").alias("shard"), F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("block"), F.size("v").alias("dim"), F.lit(False).alias("asks"), "id", "v")
    sent = asked.select(F.explode(F.sequence(F.lit(0), F.lit(shards - 1))).alias("shard"), F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("int").alias("block"), F.size("v").alias("dim"), F.lit(True).alias("asks"), "id", "v")

    def run(group: pa.Table) -> pa.Table:
        ids, dim = group.column("id").to_numpy(), group.column("dim")[0].as_py()
        values = group.column("v").combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(-1, dim)
        asks = group.column("asks").to_numpy(zero_copy_only=False)
        out: list[tuple] = []
        if asks.any() and not asks.all():
            forest = Forest(values[~asks], trees, seed=int(group.column("shard")[0].as_py()))
            found = forest.search(ids[~asks], values[asks], ids[asks], k, share, least)
            out = [(own, int(i), float(d)) for own, who, distance in found for i, d in zip(who, distance)]
        return pa.table({name: pa.array([r[i] for r in out], kind) for i, (name, kind) in enumerate((("query_id", pa.int64()), ("id", pa.int64()), ("score", pa.float64())))})

    met = placed.unionByName(sent).groupBy("shard", "block", "dim").applyInArrow(run, "query_id long, id long, score double")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy("score", "id"))
    best = met.withColumn("rank", rank).where(F.col("rank") <= k)
    return best.select("query_id", F.col("rank").cast("int").alias("rank"), F.col("id").alias(id_col), "score")


def exact(vectors: DataFrame, queries: DataFrame, k: int = 10, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """The same by brute force, to measure recall with: every row is a candidate."""
    return nearest(vectors, queries, k, trees=1, share=1.0, id_col=id_col, vector_col=vector_col)


def op4_prefix_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "embeddings")
    return nearest(rows, rows.where("vec_id % 100 = 0"))
