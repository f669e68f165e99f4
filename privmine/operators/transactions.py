"""One sorted set of item numbers per person."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from privmine.session import cut_lineage
from privmine.sources import standins

#: Items up to which the alphabet is broadcast; beyond it the join is left to the planner.
ALPHABET_ROWS = 5_000_000


def alphabet(items: DataFrame, large: bool = False) -> DataFrame:
    """(item_id, item), numbered from 0 in the order of the strings.

    One task numbers them, which takes alphabets of some ten million items. ``large`` sorts by ranges instead
    and numbers each range by itself, with the same result; one count a range reaches the driver.
    """
    known = items.where("item is not null").select("item").distinct()
    if not large:
        return known.select((F.row_number().over(Window.orderBy("item")) - 1).alias("item_id"), "item")
    placed = cut_lineage(known.orderBy("item").select("item", F.monotonically_increasing_id().alias("_at")))
    place, rank = F.shiftright("_at", 33), F.col("_at").bitwiseAND(F.lit((1 << 33) - 1))
    before, sizes = 0, {}
    for r in placed.groupBy(place.alias("range")).agg(F.count(F.lit(1)).alias("n")).orderBy("range").collect():
        sizes[r["range"]], before = before, before + r["n"]
    offset = F.create_map(*[F.lit(x) for pair in sizes.items() for x in pair]) if sizes else F.lit(None).cast("map<bigint,bigint>")
    return placed.select((F.element_at(offset, place.cast("int")) + rank).cast("int").alias("item_id"), "item")


def encode(pairs: DataFrame, letters: DataFrame) -> DataFrame:
    """(tid, item_id) without repeats; unknown items and null ids are dropped, row by row."""
    small = F.broadcast(letters) if letters.limit(ALPHABET_ROWS + 1).count() <= ALPHABET_ROWS else letters
    return pairs.where("tid is not null and item is not null").join(small, "item").select("tid", "item_id").distinct()


def build_transactions(pairs: DataFrame, letters: DataFrame, everyone: DataFrame | None = None) -> DataFrame:
    """(tid, items): one shuffle by tid. ``everyone`` (tid) adds people without items as empty sets."""
    small = F.broadcast(letters) if letters.limit(ALPHABET_ROWS + 1).count() <= ALPHABET_ROWS else letters
    known = pairs.where("tid is not null and item is not null").join(small, "item")
    tx = known.groupBy("tid").agg(F.array_sort(F.collect_set("item_id")).alias("items"))
    if everyone is None:
        return tx
    return everyone.select("tid").distinct().join(tx, "tid", "left").select("tid", F.coalesce("items", F.array().cast("array<int>")).alias("items"))


def validate_transactions(tx: DataFrame, n_items: int) -> DataFrame:
    """Sets made distinct, sorted and null-free, with numbers of the alphabet only: a local map."""
    own = F.filter(F.array_distinct(F.coalesce("items", F.array().cast("array<int>"))), lambda x: x.isNotNull() & (x >= 0) & (x < n_items))
    return tx.where("tid is not null").select("tid", F.array_sort(own).alias("items"))


def standin(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, DataFrame]:
    """(transactions, alphabet) of a named database over the given tables."""
    letters = alphabet(standins.alphabet_items(spark, sf_dir, name))
    return build_transactions(standins.pairs(spark, sf_dir, name), letters), letters


def profile(tx: DataFrame, letters: DataFrame) -> DataFrame:
    """N, alphabet size, largest and mean cardinality."""
    sizes = tx.agg(F.count(F.lit(1)).alias("n"), F.max(F.size("items")).cast("long").alias("max_card"), F.round(F.avg(F.size("items")), 6).alias("avg_card"))
    return sizes.crossJoin(letters.agg(F.count(F.lit(1)).alias("n_items"))).select("n", "n_items", "max_card", "avg_card")
