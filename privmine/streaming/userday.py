"""Transactions from a stream of events, and their private release window by window.

The privacy unit is the (user, window) pair. A user who occurs in several windows spends the budget of
each: :class:`WindowRelease` books every window, and :func:`limited` caps how many windows a user joins.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import replace

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from privmine.operators import miner
from privmine.plans.config import MinerConfig

SCHEMA = "user_id long, ts timestamp, event_type string, value double, props string"


def read_events(spark: SparkSession, path: str, schema: str = SCHEMA, files_per_trigger: int = 1, bytes_per_trigger: int | None = None) -> DataFrame:
    """A stream of the files of ``path``; with ``bytes_per_trigger`` a batch has files of about so many bytes, however many they are."""
    limit = ("maxBytesPerTrigger", bytes_per_trigger) if bytes_per_trigger else ("maxFilesPerTrigger", files_per_trigger)
    reader = spark.readStream.schema(schema).option(*limit)
    folder, _, name = path.rstrip("/").rpartition("/")
    if all(f.endswith(f"/{name}") for f in spark.read.parquet(path).inputFiles()):  # a stream reads folders only
        reader, path = reader.option("pathGlobFilter", name), folder
    rows = reader.parquet(path)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))  # watermarks need an instant


def windowed(events: DataFrame, length: str = "1 day", slide: str | None = None, lateness: str | None = "1 hour") -> DataFrame:
    """(start, user_id, items): tumbling windows, or sliding ones, in which an event counts several times.

    Without ``lateness`` no window is ever closed and no event comes too late.
    """
    window = F.window("ts", length, slide) if slide else F.window("ts", length)
    sets = (events.withWatermark("ts", lateness) if lateness else events).groupBy(window.alias("w"), "user_id").agg(F.collect_set("event_type").alias("items"))
    return sets.select(F.col("w.start").alias("start"), "user_id", F.array_sort("items").alias("items"))


def sessions(events: DataFrame, gap: str = "30 minutes", lateness: str = "1 hour") -> DataFrame:
    """A transaction is a session: events of a user with no longer pause than ``gap``."""
    sets = events.withWatermark("ts", lateness).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.collect_set("event_type").alias("items"))
    return sets.select(F.col("w.start").alias("start"), "user_id", F.array_sort("items").alias("items"))


def limited(events: DataFrame, most_days: int, lateness: str = "1 hour") -> DataFrame:
    """Events of each user's first ``most_days`` distinct days, as they come in: bounds what a user spends in all."""

    def keep(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        days = set(state.get[0].split(",")) if state.exists else set()
        for frame in frames:
            frame = frame.sort_values("ts")
            own = frame["ts"].dt.strftime("%Y-%m-%d")
            for day in own.unique():
                if day not in days and len(days) < most_days:
                    days.add(day)
            yield frame[own.isin(days)][["user_id", "ts", "event_type"]]
        state.update((",".join(sorted(days - {""})),))

    rows = events.select("user_id", "ts", "event_type").withWatermark("ts", lateness)
    return rows.groupBy("user_id").applyInPandasWithState(keep, "user_id long, ts timestamp, event_type string", "days string", "append", GroupStateTimeout.NoTimeout)


BOOKED = "start string, eps double"
RELEASED = "start string, size int, itemset array<int>, noisy long"


class WindowRelease:
    """A ``foreachBatch`` sink: mines every window that is closed, once, with noise of its own.

    ``path`` (a folder that outlives the stream) holds the ledger and the releases. A window is booked before
    it is mined, so one that a crash interrupts is never released a second time: its budget is gone. Without a
    path both live as long as this object.
    """

    def __init__(self, letters: DataFrame, cfg: MinerConfig, max_size: int = 2, path: str | None = None):
        self.letters, self.cfg, self.max_size, self.path = letters, cfg, max_size, path
        self.released: dict[str, list] = {}
        self.ledger: list[tuple] = [tuple(r) for r in self.read("ledger", BOOKED).collect()] if path else []
        self.booked = {start for start, _ in self.ledger}

    def read(self, name: str, schema: str) -> DataFrame:
        spark = self.letters.sparkSession
        spark.createDataFrame([], schema).write.mode("append").parquet(f"{self.path}/{name}")
        return spark.read.schema(schema).parquet(f"{self.path}/{name}")

    def put(self, name: str, schema: str, rows: list[tuple]) -> None:
        if self.path:
            self.letters.sparkSession.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(f"{self.path}/{name}")

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        rows = batch.select("start", F.col("user_id").alias("tid"), F.explode("items").alias("item")).join(self.letters, "item")
        sets = rows.groupBy("start", "tid").agg(F.array_sort(F.collect_set("item_id")).alias("items")).cache()
        for r in sets.select("start").distinct().orderBy("start").collect():
            start = str(r["start"])
            if start in self.booked:
                continue  # a window that is out is never released again
            self.booked.add(start)
            self.ledger.append((start, self.cfg.eps))
            self.put("ledger", BOOKED, [self.ledger[-1]])
            cfg = replace(self.cfg, noise=self.cfg.noise.for_release(start))
            out = miner.mine_bounded(sets.where(F.col("start") == r["start"]).select("tid", "items"), self.letters, self.max_size, cfg)
            self.released[start] = [(tuple(x["itemset"]), x["noisy"]) for x in out.reported.collect()]
            self.put("released", RELEASED, [(start, len(s), list(s), n) for s, n in self.released[start]])
        sets.unpersist()
