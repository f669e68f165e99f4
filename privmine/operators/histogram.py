"""How long transactions are, privately, and the cap that covers most of them."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from privmine.functions.noise import NoiseSource

STAGE = "hist"


def cardinality_histogram(tx: DataFrame, card_max: int) -> DataFrame:
    """(card, cnt) for every length from 1 to the public ``card_max``, zeros included."""
    cells = tx.sparkSession.range(1, card_max + 1).select(F.col("id").cast("int").alias("card"))
    counts = tx.groupBy(F.size("items").alias("card")).agg(F.count(F.lit(1)).alias("cnt"))
    return cells.join(F.broadcast(counts.where(F.col("card").between(1, card_max))), "card", "left").select("card", F.coalesce("cnt", F.lit(0)).cast("long").alias("cnt"))


def private_histogram(tx: DataFrame, eps: float, card_max: int, n: int, noise: NoiseSource, doubling: int = 1) -> DataFrame:
    """(card, noisy, frac): one draw for every cell, none of them clamped."""
    noisy = F.col("cnt") + noise.geometric(eps / doubling, STAGE, F.col("card"))
    return cardinality_histogram(tx, card_max).select("card", noisy.alias("noisy")).withColumn("frac", F.col("noisy") / F.lit(float(max(n, 1))))


def cap_by_window(hist: DataFrame, coverage: float) -> DataFrame:
    """(cap): the smallest length whose cumulative share reaches ``coverage``, else the largest."""
    total = F.sum("frac").over(Window.orderBy("card").rowsBetween(Window.unboundedPreceding, 0))
    reached = hist.select("card", total.alias("share"))
    return reached.agg(F.coalesce(F.min(F.when(F.col("share") >= coverage, F.col("card"))), F.max("card")).alias("cap"))


def post_process(hist: dict[int, float], mode: str) -> dict[int, float]:
    """Shares as they are, without negative cells, or without those and flat from the first empty cell on."""
    if mode == "raw":
        return hist
    out, ended = {}, False
    for card in sorted(hist):
        ended = ended or mode == "monotone_tail" and hist[card] <= 0
        out[card] = 0.0 if ended else max(0.0, hist[card])
    return out


def choose_cap(hist: dict[int, float], coverage: float = 0.85) -> int:
    """The same on the driver: at most ``card_max`` noisy numbers are there."""
    share = 0.0
    for card in sorted(hist):
        share += hist[card]
        if share >= coverage:
            return card
    return max(hist)
