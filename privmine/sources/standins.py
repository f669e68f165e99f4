"""Transaction databases made of the given tables: pairs (tid, item) and the public alphabet of each."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from privmine.sources.io import load

WORD = "[a-z]+"


def words(text: str | F.Column = "text"):
    return F.explode(F.array_distinct(F.regexp_extract_all(F.lower(F.col(text) if isinstance(text, str) else text), F.lit(WORD), F.lit(0))))


def strip_html(html):
    """Text of a page: scripts, styles and tags go."""
    for block in (r"(?is)<script\b.*?</script>", r"(?is)<style\b.*?</style>", r"(?s)<[^>]*>"):
        html = F.regexp_replace(html, block, " ")
    return html


def pairs(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    get = lambda t, *c: load(spark, sf_dir, t, *c)
    group, _, item = name.partition("_")
    if group in ("order", "cust") and item in ("brand", "type", "size", "part", "supp"):
        lines = get("lineitem", "l_orderkey", "l_partkey", "l_suppkey")
        if item in ("brand", "type", "size"):
            lines = lines.join(get("part", "p_partkey", f"p_{item}"), lines.l_partkey == F.col("p_partkey"))
        column = {"part": "l_partkey", "supp": "l_suppkey"}.get(item, f"p_{item}")
        if group == "cust":
            lines = lines.join(get("orders", "o_orderkey", "o_custkey"), lines.l_orderkey == F.col("o_orderkey"))
        return lines.select(F.col("o_custkey" if group == "cust" else "l_orderkey").alias("tid"), F.col(column).cast("string").alias("item"))
    if name == "userday_event":
        day = F.datediff(F.to_date("ts"), F.lit("1970-01-01"))
        return get("events", "user_id", "ts", "event_type").select((F.col("user_id") * 100_000 + day).alias("tid"), F.col("event_type").alias("item"))
    if name == "user_eventhour":
        return get("events", "user_id", "ts", "event_type").select(F.col("user_id").alias("tid"), F.concat("event_type", F.lit("@"), F.hour("ts").cast("string")).alias("item"))
    if name in ("doc_word_en", "doc_bench_en"):
        found = get("documents", "doc_id", "text", "lang").where("lang = 'en'").select(F.col("doc_id").alias("tid"), words().alias("item"))
        return found if name == "doc_word_en" else found.join(alphabet_items(spark, sf_dir, name), "item", "left_semi").select("tid", "item")
    if name == "conv_word":
        return get("conversations", "conv_id", "text").select(F.col("conv_id").alias("tid"), words().alias("item"))
    if name == "page_word":
        return get("pages", "page_id", "html").select(F.col("page_id").alias("tid"), words(strip_html(F.col("html"))).alias("item"))
    raise KeyError(name)


def alphabet_items(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The public items, from dimension tables or public lists only."""
    get = lambda t, *c: load(spark, sf_dir, t, *c)
    item = name.partition("_")[2]
    if name.startswith(("order_", "cust_")):
        table, column = {"supp": ("supplier", "s_suppkey"), "part": ("part", "p_partkey")}.get(item, ("part", f"p_{item}"))
        return get(table, column).select(F.col(column).cast("string").alias("item")).distinct()
    if name in ("userday_event", "user_eventhour"):
        kinds = get("events", "event_type").select(F.col("event_type").alias("item")).distinct()  # a fixed list of event types
        return kinds if name == "userday_event" else kinds.crossJoin(spark.range(24)).select(F.concat("item", F.lit("@"), F.col("id").cast("string")).alias("item"))
    if name == "doc_bench_en":
        return get("benchmark", "text").select(words().alias("item")).distinct()
    # no public list is given for these: the observed words stand in for one (statistics only, not for private runs)
    return pairs(spark, sf_dir, name).select("item").distinct()


NAMES = ("order_brand", "order_type", "order_size", "order_supp", "order_part", "cust_brand", "cust_part", "userday_event", "user_eventhour", "doc_word_en", "doc_bench_en", "conv_word", "page_word")
