"""The SQL surface as queries."""

from __future__ import annotations

from pyspark.sql import functions as F

from privmine.functions import surface
from privmine.functions.noise import geometric_sql
from privmine.operators.support import key_of
from privmine.queries import sql
from privmine.queries.mining import standin
from privmine.queries.registry import query
from privmine.sources.io import load


@query(f"select k, {geometric_sql('1', '0.05', 's', 'k')} as z, round(case when k + 2 <= 4 then 1.0 else (4 / cast(k + 2 as double)) * (3 / cast(k + 1 as double)) end, 9) as kept, round((25 * ln(2) + ln((1 - 0.5) / 0.5)) / (2 * 0.2 * (k + 1) + 2), 9) as eps from (select o_orderkey as k from orders)")
def q_sql_functions(spark, sf_dir):
    surface.register(spark)
    load(spark, sf_dir, "orders", "o_orderkey").createOrReplaceTempView("sql_functions_orders")
    return spark.sql("SELECT o_orderkey AS k, geo_noise(0.05d, concat('1|s|', o_orderkey)) AS z, round(survival(int(o_orderkey + 2), 2, 4), 9) AS kept, round(eps_lower_bound(25d, double(o_orderkey + 1), 0.2d, 0.5d), 9) AS eps FROM sql_functions_orders")


@query(f"with {sql.base('order_type')} select itemset, support from ({sql.supports(3)}) where support > 1000")
def q_sql_itemsets(spark, sf_dir):
    surface.register(spark)
    standin(spark, sf_dir, "order_type")[0].createOrReplaceTempView("order_type_tx")
    return surface.itemsets_sql(spark, "order_type_tx", 1000, 3).select(key_of("itemset").alias("itemset"), "support")


@query()
def q_sql_posterior(spark, sf_dir):
    surface.register(spark)
    load(spark, sf_dir, "lineitem", "l_linenumber", "l_quantity").createOrReplaceTempView("sql_posterior_lines")
    counts = "SELECT l_linenumber, l_quantity, count(*) AS n FROM sql_posterior_lines GROUP BY l_linenumber, l_quantity"
    return spark.sql(f"SELECT l_linenumber AS g, round(posterior_mean(n, 0.1d, (SELECT count(*) FROM sql_posterior_lines)), 6) AS mean FROM ({counts}) GROUP BY l_linenumber")


@query("with recursive b as (select count(distinct p_brand) as n from lineitem join part on l_partkey = p_partkey), up as (select 1 as size, n as itemsets, n from b union all select size + 1, itemsets * (n - size) // (size + 1), n from up where size < 5) select size, itemsets from up")
def q_sql_recursive(spark, sf_dir):
    load(spark, sf_dir, "lineitem", "l_partkey").join(load(spark, sf_dir, "part", "p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey")).createOrReplaceTempView("sql_recursive_brands")
    return spark.sql("WITH RECURSIVE up AS (SELECT 1 AS size, count(DISTINCT p_brand) AS itemsets, count(DISTINCT p_brand) AS n FROM sql_recursive_brands UNION ALL SELECT size + 1, itemsets * (n - size) div (size + 1), n FROM up WHERE size < 5) SELECT size, itemsets FROM up")


@query(f"with {sql.base('order_brand')}, s as (select tid, count(*) as card from tx group by tid) select case when grouping(card) = 1 then -1 else card end as card, count(*) as n from s group by grouping sets ((card), ())")
def q_grouping_sets(spark, sf_dir):
    standin(spark, sf_dir)[0].select(F.size("items").cast("long").alias("card")).createOrReplaceTempView("order_brand_sizes")
    return spark.sql("SELECT CASE WHEN grouping(card) = 1 THEN -1 ELSE card END AS card, count(*) AS n FROM order_brand_sizes GROUP BY GROUPING SETS ((card), ())")
