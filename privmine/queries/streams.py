"""Streaming queries: the stream is run to its end and read back."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from privmine.queries.registry import query
from privmine.session import prepare, remove, settings, table
from privmine.streaming import userday

STATE = {"spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"}
PARTITIONS = "spark.sql.shuffle.partitions"
#: Bytes of input for each store of state.
STORE_BYTES = 1 << 20
#: Bytes of input for each batch: each batch opens and commits every store, however few rows it has.
BATCH_BYTES = 256 << 20


def state_partitions(spark, size: int) -> int:
    """How many stores hold the state of ``size`` bytes of input: each takes its time to open, however few rows it has."""
    return max(1, min(int(spark.conf.get(PARTITIONS)), max(spark.sparkContext.defaultParallelism, -(-size // STORE_BYTES))))


def collected(df, mode: str, size: int, keys: tuple[str, ...] = ()):
    """The rows of a stream that is run to its end, as files in the checkpoint folder: none of them pass the driver.

    In ``complete`` mode every batch holds the whole result, and the files of the one before it go. In ``update``
    mode a batch holds the rows of the ``keys`` that it changed, and the last row of each key counts. State is kept
    in RocksDB, on the disks of the executors, whose memory need not hold every window.
    """
    spark = prepare(df.sparkSession)
    where = f"{spark.sparkContext.getCheckpointDir()}/s{uuid.uuid4().hex}"
    rows = lambda batch: f"{where}/rows/batch={batch}"
    batches = set()

    def put(batch, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(rows(batch_id))
        batches.add(batch_id)
        if mode == "complete" and batch_id:
            remove(spark, rows(batch_id - 1))

    spark.createDataFrame([], df.schema).write.parquet(rows(-1))  # a stream without input has no batch
    with settings(spark, STATE | {PARTITIONS: str(state_partitions(spark, size))}):
        stream = df.writeStream.foreachBatch(put).outputMode(mode).option("checkpointLocation", f"{where}/stream").trigger(availableNow=True).start()
        stream.awaitTermination()
    found = spark.read.schema(df.schema).parquet(f"{where}/rows")
    if mode == "update" and len(batches) > 1:
        rest = [c for c in df.columns if c not in keys]
        last = found.groupBy(*keys).agg(F.max_by(F.struct(*rest), F.col("batch").cast("long")).alias("last"))
        found = last.select(*(F.col(c) if c in keys else F.col(f"last.{c}") for c in df.columns))
    return found.select(*df.columns)


def events(spark, sf_dir):
    return userday.read_events(spark, f"{sf_dir}/events.parquet", spark.read.parquet(f"{sf_dir}/events.parquet").schema, bytes_per_trigger=BATCH_BYTES)


def size_of(spark, sf_dir) -> int:
    return int(table(spark, sf_dir, "events")._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())


def daily(window: str) -> str:
    return f"select {window} as day, user_id, string_agg(distinct event_type, '|' order by event_type) as items from events group by 1, 2"


def named(df):
    return df.select(F.date_format("start", "yyyy-MM-dd").alias("day"), "user_id", F.array_join("items", "|").alias("items"))


@query(daily("strftime(ts, '%Y-%m-%d')"))
def q_stream_userday(spark, sf_dir):
    return named(collected(userday.windowed(events(spark, sf_dir), lateness=None), "update", size_of(spark, sf_dir), ("start", "user_id")))


@query("select strftime(d - to_days(cast(k as integer)), '%Y-%m-%d') as day, user_id, string_agg(distinct event_type, '|' order by event_type) as items from (select cast(ts as date) as d, user_id, event_type from events), range(7) r(k) group by 1, 2")
def q_stream_sliding(spark, sf_dir):
    return named(collected(userday.windowed(events(spark, sf_dir), "7 days", "1 day", None), "update", size_of(spark, sf_dir), ("start", "user_id")))


@query("with e as (select user_id, ts, event_type, case when ts <= lag(ts) over w + interval 30 minutes then 0 else 1 end as new from events window w as (partition by user_id order by ts)), s as (select *, sum(new) over (partition by user_id order by ts rows unbounded preceding) as k from e) select user_id, count(*) as sessions, sum(n) as items from (select user_id, k, count(distinct event_type) as n from s group by 1, 2) group by user_id")
def q_stream_sessions(spark, sf_dir):
    found = collected(userday.sessions(events(spark, sf_dir)), "complete", size_of(spark, sf_dir))
    return found.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.sum(F.size("items")).alias("items"))


@query("select user_id, least(count(distinct cast(ts as date)), 3) as days from events group by user_id")
def q_stream_limited(spark, sf_dir):
    kept = collected(userday.limited(events(spark, sf_dir), 3), "append", size_of(spark, sf_dir))
    return kept.groupBy("user_id").agg(F.countDistinct(F.to_date("ts")).alias("days"))
