"""The experiments as queries, on every stand-in that the survey names; two seeds each, to run in a minute or so.

``experiments.py`` runs them with ten.
"""

from __future__ import annotations

from pyspark.sql import functions as F

from privmine.functions.noise import geometric_sql
from privmine.operators import metrics
from privmine.plans import bounds, workloads
from privmine.queries import sql
from privmine.queries.registry import SQL, query
from privmine.queries.relational import q_profile

W1 = " union all ".join(f"select '{db}' as db, card, cnt from (with {sql.base(db)}, {sql.histogram(15, None)} select card, cast(noisy as bigint) as cnt from hist)" for db in ("order_brand", "order_supp"))


@query(W1)
def q_w1(spark, sf_dir):
    return workloads.cardinality(spark, sf_dir)


query(SQL["q_profile"], "q_w2")(q_profile)


SEEDS = 2


@query()
def q_w3(spark, sf_dir):
    return workloads.union([workloads.threshold_sweep(spark, sf_dir, db, rels, seeds=SEEDS) for db, rels in (("order_type", (0.10, 0.05, 0.02)), ("order_brand", (0.10, 0.02)))])


@query()
def q_w4(spark, sf_dir):
    return workloads.union([workloads.topk_sweep(spark, sf_dir, db, ks, size, SEEDS) for db, ks, size in (("order_type", (10, 25), 3), ("order_brand", (10, 50, 200), 2), ("cust_brand", (10, 50, 200), 2))])


@query()
def q_w5(spark, sf_dir):
    return workloads.union([workloads.vs_publish(spark, sf_dir, db, rel, 2, fanout, SEEDS) for db, rel, fanout in (("order_brand", 0.02, 5), ("order_type", 0.05, 6), ("doc_bench_en", 0.7, 10))])


@query()
def q_w6(spark, sf_dir):
    return workloads.union([workloads.ablation(spark, sf_dir, db, rel, 2, SEEDS) for db, rel in (("order_brand", 0.02), ("order_type", 0.05), ("doc_bench_en", 0.7))])


@query()
def q_w7(spark, sf_dir):
    return workloads.union([workloads.pairs(spark, sf_dir, db, rel, SEEDS) for db, rel in (("order_brand", 0.02), ("doc_bench_en", 0.7))])


#: Database, relative threshold and caps; the last two have long rows.
CAPS = {"order_part": (0.0025, (1, 2, 3, 4, 5, 6, 8, 13)), "cust_part": (0.025, (4, 13, 26, 54, 90)), "doc_bench_en": (0.2, (4, 8, 16, 32, 64, 93, 140, 212))}


def cap_sql(db: str, rel: float, cap: int) -> str:
    noisy = f"coalesce(c.n, 0) + {geometric_sql('1', f'(0.95 / least({cap}, (select count(*) from letters)))', 'level1', 'l.item_id')}"
    return f"""select 'cap' as workload, '{db}' as db, 'singletons' as method, '{cap:03d}' as param, -1 as size,
  round(case when o > 0 then h / o else 0.0 end, 6) as precision, 0.0::double as precision_sd, round(case when t > 0 then h / t else 0.0 end, 6) as recall, 0.0::double as recall_sd, round(2.0 * h / (o + t), 6) as f, 0.0::double as f_sd
from (with c as (select item_id, count(*) as n from ({sql.cut(cap=str(cap))}) group by item_id),
  rep as (select l.item_id from letters l left join c on c.item_id = l.item_id where {noisy} >= {rel} * (select n from n)),
  ex as (select item_id from tx group by item_id having count(*) > {rel} * (select n from n))
  select (select count(*) from rep semi join ex using (item_id)) as h, (select count(*) from rep) as o, (select count(*) from ex) as t)"""


@query(" union all ".join(f"(with {sql.base(db)} " + " union all ".join(f"({cap_sql(db, rel, c)})" for c in caps) + ")" for db, (rel, caps) in CAPS.items()))
def q_w8(spark, sf_dir):
    """One seed, so that the check draws the same noise."""
    return workloads.union([workloads.cap_sweep(spark, sf_dir, db, rel, caps, seeds=1) for db, (rel, caps) in CAPS.items()])


DBS = ("order_brand", "order_type", "order_supp", "order_part")


@query(" union all ".join(f"select '{db}' as db, n_items, minsup, (n_items * ln(2) + case when n_items < 1000 then ln(1 - pow(2.0, -n_items)) else 0 end) / (2 * 0.2 * minsup + 2) as eps from (with {sql.base(db)} select (select count(*) from letters) as n_items, 0.02 * (select n from n) as minsup)" for db in DBS))
def q_w9(spark, sf_dir):
    rows = []
    for db in DBS:
        b = workloads.Bench(spark, sf_dir, db)
        rows.append((db, b.n_items, 0.02 * b.n, bounds.eps_lower_bound(b.n_items, 0.02 * b.n, 0.2, 0.5)))
    return spark.createDataFrame(rows, "db string, n_items long, minsup double, eps double")


@query()
def q_w10(spark, sf_dir):
    """Seconds of exact and of private mining, the latter without the search for the depth, and their ratio."""
    workloads.overhead(spark, sf_dir)  # plans compiled, caches filled
    private, exact = workloads.overhead(spark, sf_dir)
    return spark.createDataFrame([("order_brand", exact, private, private / exact)], "db string, exact_s double, private_s double, ratio double")


@query()
def q_w11(spark, sf_dir):
    return workloads.union([workloads.no_cut(spark, sf_dir, db, rel, 2, SEEDS) for db, rel in (("order_brand", 0.02), ("order_supp", 0.04))])


@query()
def q_w12(spark, sf_dir):
    return workloads.large_k(spark, sf_dir, ks=(50, 200, 1000), max_size=3, seeds=1)


@query(" union all ".join(f"select '{db}' as db, n, cast(n + n * (n - 1) // 2 + n * (n - 1) * (n - 2) // 6 as bigint) as itemsets from (with {sql.base(db)} select count(*) as n from letters)" for db in DBS))
def q_w13(spark, sf_dir):
    sizes = {db: workloads.Bench(spark, sf_dir, db).n_items for db in DBS}
    return spark.createDataFrame([(db, n, bounds.count_itemsets(n, 3)) for db, n in sizes.items()], "db string, n long, itemsets long")


@query()
def q_w14(spark, sf_dir):
    """The threshold miner for top-k, and a top-k method for a threshold."""
    return workloads.topk_sweep(spark, sf_dir, "order_brand", (50,), 2, SEEDS).unionByName(workloads.threshold_sweep(spark, sf_dir, "order_brand", (0.02,), 2, SEEDS))


@query()
def q_compare(spark, sf_dir):
    """Gain in f over mining without a cut."""
    scores = workloads.no_cut(spark, sf_dir, seeds=SEEDS).select("workload", "method", "f")
    return metrics.compare(scores, "uncut").select("workload", "method", F.round("f", 6).alias("f"), F.round("gain", 6).alias("gain"))


@query()
def q_usefulness(spark, sf_dir):
    """Share of five runs that are approximate at delta 0.2."""
    from privmine.operators import exact, miner

    b = workloads.Bench(spark, sf_dir, "order_type")
    every = exact.exact_levelwise(b.tx, 0.05 * b.n, 2).cache()
    ok = None
    for seed in range(5):
        out = miner.mine_bounded(b.tx, b.letters, 2, b.config(seed, rel_minsup=0.1))
        one = metrics.delta_approx(out.reported, every, 0.1 * b.n, 0.2)
        ok = one if ok is None else ok.unionByName(one)
    return metrics.usefulness(ok, 0.5)
