"""Cutting transactions to a cap. A cut looks at one row only, so it costs no privacy."""

from __future__ import annotations

from collections import defaultdict
from itertools import combinations
from threading import Lock
from weakref import WeakKeyDictionary

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from privmine.operators.support import useful_items

#: Rows times candidates that are cut at once.
CELLS = 1 << 20


def cut_key(seed: str, stage: str, tid, item):
    """Order in which a row's items are kept."""
    return F.sha2(F.concat_ws("|", F.lit(seed), F.lit(stage), tid.cast("string"), item.cast("string")), 256)


def random_cut(tx: DataFrame, cap: int, seed: str = "1", stage: str = "cut") -> DataFrame:
    """min(cap, size) items of each row, uniformly without replacement; narrow."""
    drawn = F.slice(F.array_sort(F.transform("items", lambda x: F.struct(cut_key(seed, stage, F.col("tid"), x).alias("k"), x.alias("x")))), 1, cap)
    kept = F.array_sort(F.transform(drawn, lambda s: s["x"]))
    return tx.withColumn("items", F.when(F.size("items") <= cap, F.col("items")).otherwise(kept))


#: Random cuts of cached databases that are kept for the runs to come, and how many of each database.
CUTS: WeakKeyDictionary = WeakKeyDictionary()
CUTS_KEPT = 2
CUTS_LOCK = Lock()


def shared_cut(tx: DataFrame, cap: int, seed: str) -> DataFrame:
    """:func:`random_cut`, made once for all runs on a cached database that cut it with the same seed to the same cap."""
    if not tx.is_cached:
        return random_cut(tx, cap, seed)
    with CUTS_LOCK:
        kept = CUTS.setdefault(tx, {})
        if (cap, seed) not in kept:
            if len(kept) >= CUTS_KEPT:
                kept.pop(next(iter(kept))).unpersist()
            kept[cap, seed] = random_cut(tx, cap, seed).cache()
        return kept[cap, seed]


def random_cut_pairs(pairs: DataFrame, cap: int, seed: str = "1", stage: str = "cut") -> DataFrame:
    """The same on (tid, item_id): for rows too long for one array; every task sends at most ``cap`` pairs of a row."""
    order = Window.partitionBy("tid").orderBy(cut_key(seed, stage, F.col("tid"), F.col("item_id")))
    return pairs.withColumn("_r", F.row_number().over(order)).where(F.col("_r") <= cap).drop("_r")


def prefilter(tx: DataFrame, items: list[int]) -> DataFrame:
    """Rows without the items that are in no candidate."""
    return tx.withColumn("items", F.array_intersect("items", F.lit(sorted(items)).cast("array<int>")))


class GreedyCut:
    """Cuts single rows, guided by scored candidates of one size.

    Weights are kept as whole numbers, size times what they stand for: a candidate starts at size * score,
    and each of its items that was taken adds its score once a round. The heaviest candidate goes first,
    ties to the smaller itemset.
    """

    def __init__(self, candidates: list[tuple[tuple[int, ...], int]], cap: int, refresh: str = "compound", overflow: str = "skip"):
        self.sets = [tuple(c) for c, _ in candidates]
        self.scores = [int(s) for _, s in candidates]
        self.cap, self.refresh, self.overflow = cap, refresh, overflow
        self.size = len(self.sets[0]) if self.sets else 0
        self.holders: dict[int, list[int]] = defaultdict(list)
        for k, c in enumerate(self.sets):
            for x in c:
                self.holders[x].append(k)

    def contained(self, row: list[int]) -> list[int]:
        hits: dict[int, int] = defaultdict(int)
        for x in row:
            for k in self.holders.get(x, ()):
                hits[k] += 1
        return [k for k, n in hits.items() if n == self.size]

    def trace(self, row: list[int]):
        """(chosen so far, weights of the remaining candidates) after each round."""
        live = {k: self.size * self.scores[k] for k in self.contained(row)}
        chosen: set[int] = set()
        while live and len(chosen) < self.cap:
            fits = [k for k in live if len(chosen | set(self.sets[k])) <= self.cap] if self.overflow == "skip" else list(live)
            if not fits:
                break
            best = min(fits, key=lambda k: (-live[k], self.sets[k]))
            del live[best]
            for x in self.sets[best]:
                if len(chosen) < self.cap:
                    chosen.add(x)
            for k in live:
                hits = len(chosen & set(self.sets[k]))
                if hits:
                    live[k] = live[k] + self.scores[k] * hits if self.refresh == "compound" else self.scores[k] * (self.size + hits)
            yield chosen, live

    def cut_many(self, held: np.ndarray) -> np.ndarray:
        """What :meth:`trace` chooses in the end, for many rows at once: rows times items (ascending, of all candidates), both ways."""
        items = np.array(sorted(self.holders), np.int64)
        by_set = sorted(range(len(self.sets)), key=self.sets.__getitem__)  # of equal weights the first is taken
        members = np.searchsorted(items, np.array([self.sets[k] for k in by_set], np.int64))
        scores = np.array([self.scores[k] for k in by_set], np.int64)
        out = np.zeros(held.shape, bool)
        order = np.argsort(held.sum(axis=1), kind="stable")  # rows with about as many candidates go together
        step = max(1, CELLS // len(scores))
        for at in range(0, len(order), step):
            some = order[at : at + step]
            out[some] = self.cut_block(held[some], members, scores)
        return out

    def cut_block(self, held: np.ndarray, members: np.ndarray, scores: np.ndarray) -> np.ndarray:
        inside = np.logical_and.reduce([held[:, column] for column in members.T])
        row, which = np.nonzero(inside)
        counts = inside.sum(axis=1)
        place = np.arange(len(row)) - (np.cumsum(counts) - counts)[row]
        live = np.zeros((len(held), max(1, int(counts.max(initial=0)))), bool)
        live[row, place] = True
        known = np.zeros(live.shape, np.int64)
        known[row, place] = which
        chosen = np.zeros(held.shape, bool)
        taken = np.zeros(len(held), np.int64)
        score, sets, rows = scores[known], members[known], np.arange(len(held))
        weight, hits = self.size * score, np.zeros(live.shape, np.int64)
        while len(rows):
            fits = live & (taken[rows, None] + self.size - hits <= self.cap) if self.overflow == "skip" else live
            best = np.where(fits, weight, np.iinfo(np.int64).min).argmax(axis=1)
            own = np.arange(len(rows))
            able = fits[own, best]
            live[own, best] = False
            for k in range(self.size):
                item = sets[own, best, k]
                new = able & ~chosen[rows, item] & (taken[rows] < self.cap)
                chosen[rows[new], item[new]] = True
                taken[rows[new]] += 1
            on = able & (taken[rows] < self.cap) & live.any(axis=1)
            if not on.all():
                live, score, sets, weight, rows = live[on], score[on], sets[on], weight[on], rows[on]
            hits = sum(chosen[rows[:, None], sets[:, :, k]].astype(np.int64) for k in range(self.size))
            weight = weight + score * hits if self.refresh == "compound" else score * (self.size + hits)
        return chosen

    def cut(self, row: list[int]) -> list[int]:
        if len(row) <= self.cap:
            return row
        useful = [x for x in row if x in self.holders]
        if len(useful) <= self.cap:
            return useful  # supports of candidates stay as they are
        chosen: set[int] = set()
        for chosen, _ in self.trace(useful):
            pass
        return sorted(chosen)


def greedy_cut(tx: DataFrame, candidates: list[tuple[tuple[int, ...], int]], cap: int, refresh: str = "compound", overflow: str = "skip") -> DataFrame:
    """(tid, items): rows lose the items that are in no candidate, and those still over the cap are cut, in Arrow batches and without a shuffle.

    ``candidates`` are noisy output of earlier levels, bounded by ``MinerConfig.max_candidates``.
    """

    def run(batches):
        kernel = GreedyCut(candidates, cap, refresh, overflow)
        items = np.array(sorted(kernel.holders), np.int64)
        for part in batches:
            row, item = useful_items(part.column(1), items)
            lengths = np.bincount(row, minlength=part.num_rows)
            over = lengths > cap
            if over.any():
                place = np.cumsum(over) - 1
                long = over[row]
                held = np.zeros((int(over.sum()), len(items)), bool)
                held[place[row[long]], item[long]] = True
                kept_row, kept = np.nonzero(kernel.cut_many(held))
                row = np.concatenate([row[~long], np.flatnonzero(over)[kept_row]])
                item = np.concatenate([item[~long], kept])
                order = np.argsort(row, kind="stable")
                row, item = row[order], item[order]
            offsets = np.concatenate([[0], np.cumsum(np.bincount(row, minlength=part.num_rows))])
            lists = pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(items[item], pa.int32()))
            yield pa.RecordBatch.from_arrays([part.column(0), lists], names=["tid", "items"])

    rows = tx.where("items is not null").select("tid", "items")
    return rows.mapInArrow(run, rows.schema)


def cover_score(kept: set[int], candidates: list[tuple[tuple[int, ...], int]]) -> int:
    """Sum of the scores of the candidates within ``kept``."""
    return sum(s for c, s in candidates if set(c) <= kept)


def optimal_cut(row: list[int], candidates: list[tuple[tuple[int, ...], int]], cap: int) -> set[int]:
    """The cut with the best cover score, by trying all: small rows only, the problem is NP-hard."""
    return max((set(c) for c in combinations(sorted(row), min(cap, len(row)))), key=lambda kept: cover_score(kept, candidates))


def apply_local(tx: DataFrame, transform) -> DataFrame:
    """``transform(tx)``, refused if it moves rows between tasks: only row-by-row maps keep the privacy of what follows."""
    out = transform(tx)
    shuffles = lambda df: df._jdf.queryExecution().executedPlan().toString().count("Exchange")
    if shuffles(out) > shuffles(tx):
        raise ValueError("not a local transformation: its plan shuffles")
    return out


def cut_database(tx: DataFrame, eps: float, card_max: int, noise, coverage: float = 0.85) -> tuple[DataFrame, int, dict[int, float]]:
    """(cut transactions, cap, noisy histogram): the cap from a private histogram, then the random cut."""
    from privmine.operators.histogram import choose_cap, private_histogram

    rows = private_histogram(tx, eps, card_max, tx.count(), noise).collect()
    hist = {r["card"]: r["frac"] for r in rows}
    cap = choose_cap(hist, coverage)
    return apply_local(tx, lambda df: random_cut(df, cap, noise.seed)), cap, hist
