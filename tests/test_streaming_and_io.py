"""Streams, releases by window, sources and sinks."""

from datetime import datetime
from pathlib import Path

import pytest
from pyspark.sql import functions as F

from privmine.functions.noise import NoiseSource
from privmine.operators import miner, transactions
from privmine.plans.config import MinerConfig
from privmine.sources import io
from privmine.streaming import userday

SF = "/root/testdata/sf0.01"


def test_stream_equals_batch_and_each_window_is_released_once(spark, tmp_path):
    letters = transactions.alphabet(spark.read.parquet(f"{SF}/events.parquet").select(F.col("event_type").alias("item")))
    cfg = MinerConfig(minsup=20, card_max=5, noise=NoiseSource("none"), cap=5, thresholds="single", cut="random", recut="once")
    sink = userday.WindowRelease(letters, cfg, max_size=1)
    events = userday.read_events(spark, f"{SF}/events.parquet", spark.read.parquet(f"{SF}/events.parquet").schema)
    stream = userday.windowed(events).writeStream.outputMode("append").foreachBatch(sink).option("checkpointLocation", str(tmp_path)).trigger(availableNow=True).start()
    stream.awaitTermination()
    days = sorted(sink.released)
    assert len(days) >= 28 and len(sink.ledger) == len(days)
    tx, _ = transactions.standin(spark, SF, "userday_event")
    day = (datetime.fromisoformat(days[3]) - datetime(1970, 1, 1)).days
    own = tx.where(F.col("tid") % 100_000 == day)
    want = {(tuple(r["itemset"]), r["noisy"]) for r in miner.mine_bounded(own, letters, 1, cfg).reported.collect()}
    assert set(sink.released[days[3]]) == want
    before = dict(sink.released)
    sink(spark.createDataFrame([(datetime.fromisoformat(days[0]), 1, ["click"])], "start timestamp, user_id long, items array<string>"), 99)
    assert sink.released == before


def test_windows_survive_a_restart_and_share_no_noise(spark, tmp_path):
    letters = spark.createDataFrame([(0, "a"), (1, "b"), (2, "c")], "item_id int, item string")
    rows = [(datetime(2024, 1, d), u, ["a", "b", "c"][: 1 + (u + d) % 3]) for d in (1, 2) for u in range(300)]
    batch = spark.createDataFrame(rows, "start timestamp, user_id long, items array<string>")
    cfg = MinerConfig(minsup=1, card_max=3, cap=3, thresholds="single", cut="random", recut="once")
    sink = userday.WindowRelease(letters, cfg, 1, str(tmp_path / "out"))
    sink(batch, 0)
    assert len(sink.ledger) == 2 and len(sink.released) == 2
    again = userday.WindowRelease(letters, cfg, 1, str(tmp_path / "out"))
    again(batch, 0)
    assert not again.released and sorted(again.ledger) == sorted(sink.ledger)
    assert spark.read.parquet(str(tmp_path / "out" / "released")).count() == sum(map(len, sink.released.values()))
    # the same counts in every window, and other noise
    same = spark.createDataFrame([(datetime(2024, 1, d), u, ["a", "b", "c"]) for d in range(1, 9) for u in range(300)], "start timestamp, user_id long, items array<string>")
    out = userday.WindowRelease(letters, cfg, 1)
    out(same, 0)
    assert len({tuple(v) for v in out.released.values()}) > 1


def test_release_sink_refuses_exact_columns(spark, tmp_path):
    df = spark.createDataFrame([(1, "0|1", 12, 13.0, 14.0)], "size int, itemset string, noisy long, report_est double, extend_est double")
    io.write_release(df, str(tmp_path / "out"), "run1")
    assert spark.read.parquet(str(tmp_path / "out")).count() == 1
    with pytest.raises(ValueError):
        io.write_release(df.withColumn("support", F.lit(1)), str(tmp_path / "out"), "run2")


def test_sources(spark, tmp_path):
    (tmp_path / "baskets").mkdir()
    (tmp_path / "baskets" / "a.txt").write_text("1 5 9\n\n5\n")
    pairs = io.read_baskets(spark, str(tmp_path / "baskets"))
    assert sorted(r["item"] for r in pairs.collect()) == ["1", "5", "5", "9"] and pairs.select("tid").distinct().count() == 2
    io.register_basket_source(spark)
    df = spark.createDataFrame([(1, "a"), (2, "b")], "tid long, item string")
    for fmt in ("csv", "json", "orc", "parquet"):
        df.write.format(fmt).save(str(tmp_path / fmt))
        assert {(r["tid"], r["item"]) for r in io.read_pairs(spark, str(tmp_path / fmt), fmt, "tid long, item string").collect()} == {(1, "a"), (2, "b")}
    df.createOrReplaceTempView("some_pairs")
    assert io.from_sql(spark, "select tid, item from some_pairs").count() == 2
    tx, _ = transactions.standin(spark, SF, "order_type")
    io.write_encoded(tx, str(tmp_path / "tx"), 3)
    assert spark.read.parquet(str(tmp_path / "tx")).count() == tx.count()
    own = spark.read.format("baskets").option("path", str(tmp_path / "baskets")).load()
    assert sorted(r["item"] for r in own.collect()) == ["1", "5", "5", "9"]


def test_plans(spark):
    """Pruned scans, one exchange for a count, broadcast candidates."""
    from privmine.operators.support import count_supports

    tx, letters = transactions.standin(spark, SF, "order_brand")
    plan = tx._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<l_orderkey:bigint,l_partkey:bigint>" in plan.replace(",l_suppkey:bigint", "")
    every = letters.select(F.array("item_id").alias("itemset"))
    counts = count_supports(spark.read.parquet(f"{SF}/lineitem.parquet").select(F.array(F.col("l_linenumber")).alias("items")), every, 1)
    text = counts._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in text and text.count("Exchange hashpartitioning") <= 3


def test_sessions_do_not_pass_the_driver(spark):
    from privmine.queries import streams

    plan = streams.q_stream_sessions(spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "parquet" in plan and "LocalTableScan" not in plan


def test_sliding_windows_do_not_pass_the_driver(spark):
    from privmine.queries import streams

    plan = streams.q_stream_sliding(spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "parquet" in plan and "LocalTableScan" not in plan


def test_few_rows_open_few_stores(spark):
    from privmine.queries import streams

    assert streams.state_partitions(spark, 1) <= spark.sparkContext.defaultParallelism
    with streams.settings(spark, {streams.PARTITIONS: "200"}):
        assert streams.state_partitions(spark, 100 << 20) == 100 and streams.state_partitions(spark, 1 << 40) == 200


def split_events(spark, tmp_path, n=12):
    """The events in ``n`` files that are in no order of time, and how many batches the streams below have run."""
    spark.read.parquet(f"{SF}/events.parquet").limit(600).repartition(n).write.parquet(str(tmp_path / "events.parquet"))
    return lambda: len(list(Path(spark.sparkContext.getCheckpointDir().removeprefix("file:")).glob("s*/stream/commits/[0-9]*")))


@pytest.mark.parametrize("name", ["q_stream_userday", "q_stream_sliding"])
def test_many_small_files_are_one_batch(spark, tmp_path, name):
    from privmine.queries import streams

    batches = split_events(spark, tmp_path)
    before = batches()
    assert getattr(streams, name)(spark, str(tmp_path)).count() and batches() == before + 1


@pytest.mark.parametrize("name", ["q_stream_userday", "q_stream_sliding"])
def test_batches_hold_only_what_they_change(spark, tmp_path, name, monkeypatch):
    """Many batches give what one gives, late events count, and a batch writes no row that it did not change."""
    import duckdb

    from privmine.queries import registry, streams

    batches = split_events(spark, tmp_path)
    monkeypatch.setattr(streams, "BATCH_BYTES", 1)
    before = batches()
    out = getattr(streams, name)(spark, str(tmp_path))
    assert batches() == before + 12
    con = duckdb.connect()
    con.execute(f"create view events as from '{tmp_path}/events.parquet/*.parquet'")
    want = con.execute(registry.SQL[name]).fetchall()
    assert sorted(map(tuple, out.collect())) == sorted(want)
    written = sum(spark.read.parquet(f).count() for f in out.inputFiles())
    assert len(want) < written <= 600 * (7 if name == "q_stream_sliding" else 1)
