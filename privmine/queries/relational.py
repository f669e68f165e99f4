"""Transactions, profiles and the relational operators around the methods."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from privmine.operators import histogram, transactions
from privmine.queries import sql
from privmine.queries.registry import query
from privmine.sources import standins
from privmine.sources.io import load


def register_transactions(db: str) -> None:
    def q(spark: SparkSession, sf_dir: str) -> DataFrame:
        tx, letters = transactions.standin(spark, sf_dir, db)
        names = F.array_join(F.transform("items", lambda x: x.cast("string")), "|")
        return tx.select(F.col("tid").cast("long").alias("tid"), F.size("items").cast("long").alias("n_items"), names.alias("items"))

    query(f"with {sql.base(db)} select cast(tid as bigint) as tid, count(*) as n_items, string_agg(cast(item_id as varchar), '|' order by item_id) as items from tx group by tid", f"q_tx_{db}")(q)


for _db in standins.NAMES:
    register_transactions(_db)

PROFILED = ("order_brand", "order_type", "order_supp", "order_part", "cust_brand", "userday_event", "doc_bench_en")


def profile_sql(dbs) -> str:
    one = "select '{db}' as name, n, n_items, max_card, round(avg_card, 6) as avg_card from (with {base} select (select n from n) as n, (select count(*) from letters) as n_items, max(c) as max_card, avg(c) as avg_card from (select count(*) as c from tx group by tid))"
    return " union all ".join(one.format(db=db, base=sql.base(db)) for db in dbs)


@query(profile_sql(PROFILED))
def q_profile(spark, sf_dir):
    out = None
    for db in PROFILED:
        one = transactions.profile(*transactions.standin(spark, sf_dir, db)).select(F.lit(db).alias("name"), "*")
        out = one if out is None else out.unionByName(one)
    return out


@query(f"with {sql.base('order_brand')}, {sql.histogram(15, None)} select card, cast(noisy as bigint) as cnt from hist")
def q_cardinality_hist(spark, sf_dir):
    return histogram.cardinality_histogram(transactions.standin(spark, sf_dir, "order_brand")[0], 15)


@query(f"with {sql.base('order_brand')}, {sql.histogram(15, None)}, {sql.CAP} select cap from cap")
def q_cap_choice(spark, sf_dir):
    tx = transactions.standin(spark, sf_dir, "order_brand")[0]
    hist = histogram.cardinality_histogram(tx, 15).crossJoin(tx.agg(F.count(F.lit(1)).cast("double").alias("n")))
    return histogram.cap_by_window(hist.select("card", (F.col("cnt") / F.col("n")).alias("frac")), 0.85)


@query(f"with {sql.base('order_supp')}, s as (select tid, count(*) as card from tx group by tid) select b.band, count(*) as n, sum(card) as items from s join (values ('short', 1, 7), ('long', 7, 13), ('very long', 13, 1000)) b(band, lo, hi) on card >= lo and card < hi group by b.band")
def q_card_bands(spark, sf_dir):
    tx = transactions.standin(spark, sf_dir, "order_supp")[0].select(F.size("items").alias("card"))
    bands = spark.createDataFrame([("short", 1, 7), ("long", 7, 13), ("very long", 13, 1000)], "band string, lo int, hi int")
    joined = tx.join(F.broadcast(bands), (F.col("card") >= F.col("lo")) & (F.col("card") < F.col("hi")))
    return joined.groupBy("band").agg(F.count(F.lit(1)).alias("n"), F.sum("card").alias("items"))


@query("select lang, count(*) as n, sum(length(text)) as chars from documents where lang in ('en', 'de') group by lang")
def q_filter_lang(spark, sf_dir):
    docs = load(spark, sf_dir, "documents", "lang", "text").where(F.col("lang").isin("en", "de"))
    return docs.groupBy("lang").agg(F.count(F.lit(1)).alias("n"), F.sum(F.length("text")).alias("chars"))


@query(f"with {sql.base('order_brand')} select cast(tid as bigint) as tid, count(*) as n_items from tx group by tid having count(*) > 6")
def q_long_tx(spark, sf_dir):
    return transactions.standin(spark, sf_dir, "order_brand")[0].where(F.size("items") > 6).select(F.col("tid").cast("long").alias("tid"), F.size("items").cast("long").alias("n_items"))


@query("select r_name, p_brand, count(*) as n from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey join part on l_partkey = p_partkey group by rollup (r_name, p_brand)")
def q_rollup_sizes(spark, sf_dir):
    get = lambda t, *c: load(spark, sf_dir, t, *c)
    lines = get("lineitem", "l_orderkey", "l_partkey").join(get("orders", "o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    lines = lines.join(get("customer", "c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey")).join(get("nation", "n_nationkey", "n_regionkey"), F.col("c_nationkey") == F.col("n_nationkey"))
    lines = lines.join(get("region", "r_regionkey", "r_name"), F.col("n_regionkey") == F.col("r_regionkey")).join(get("part", "p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
    return lines.rollup("r_name", "p_brand").agg(F.count(F.lit(1)).alias("n"))


@query("select p_brand, p_type, count(*) as n, count(distinct l_orderkey) as orders from lineitem join part on l_partkey = p_partkey group by cube (p_brand, p_type)")
def q_cube_brand_type(spark, sf_dir):
    lines = load(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey").join(load(spark, sf_dir, "part", "p_partkey", "p_brand", "p_type"), F.col("l_partkey") == F.col("p_partkey"))
    return lines.cube("p_brand", "p_type").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("l_orderkey").alias("orders"))


POLICY = "(values (timestamp '2024-01-01 00:00:00', 3), (timestamp '2024-01-10 12:00:00', 4), (timestamp '2024-01-20 06:00:00', 5)) p(since, cap)"


@query(f"select cap, count(*) as n, count(distinct user_id) as users from (select e.user_id, arg_max(p.cap, p.since) as cap from (select user_id, ts, row_number() over () as k from events) e join {POLICY} on e.ts >= p.since group by e.k, e.user_id) group by cap")
def q_policy_asof(spark, sf_dir):
    events = load(spark, sf_dir, "events", "user_id", "ts").withColumn("k", F.monotonically_increasing_id())
    policy = spark.sql("select timestamp'2024-01-01 00:00:00' since, 3 cap union all select timestamp'2024-01-10 12:00:00', 4 union all select timestamp'2024-01-20 06:00:00', 5")
    last = Window.partitionBy("k").orderBy(F.desc("since"))
    met = events.join(F.broadcast(policy), F.col("ts") >= F.col("since")).withColumn("r", F.row_number().over(last)).where("r = 1")
    return met.groupBy("cap").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("user_id").alias("users"))


@query("select event_type, cast(json_extract(props, '$.k') as bigint) % 5 as bucket, count(*) as n, round(sum(value), 2) as total from events group by 1, 2")
def q_event_props(spark, sf_dir):
    events = load(spark, sf_dir, "events", "event_type", "value", "props")
    return events.groupBy("event_type", (F.get_json_object("props", "$.k").cast("long") % 5).alias("bucket")).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 2).alias("total"))


@query("select p_brand, " + ", ".join(f"nullif(count(*) filter (p_size = {k}), 0) as size_{k}" for k in range(1, 6)) + " from lineitem join part on l_partkey = p_partkey group by p_brand")
def q_pivot_sizes(spark, sf_dir):
    lines = load(spark, sf_dir, "lineitem", "l_partkey").join(load(spark, sf_dir, "part", "p_partkey", "p_brand", "p_size"), F.col("l_partkey") == F.col("p_partkey"))
    wide = lines.groupBy("p_brand").pivot("p_size", [1, 2, 3, 4, 5]).agg(F.count(F.lit(1)))
    return wide.select("p_brand", *[F.col(str(k)).alias(f"size_{k}") for k in range(1, 6)])
