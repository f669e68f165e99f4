"""Exact mining, candidates, scores, measures, and the closed formulas."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from privmine.operators import candidates, exact, metrics, support, transactions
from privmine.operators.support import key_of
from privmine.plans import bounds, inference
from privmine.queries import sql
from privmine.queries.registry import query
from privmine.sources.io import load

OB, OT = sql.base("order_brand"), sql.base("order_type")


def standin(spark, sf_dir, db="order_brand"):
    return transactions.standin(spark, sf_dir, db)


def shown(df, *more):
    return df.select(key_of("itemset").alias("itemset"), *more)


def n_of(tx) -> int:
    return tx.count()


def register_exact(name: str, db: str, size: int, rel: float) -> None:
    def q(spark, sf_dir):
        tx, _ = standin(spark, sf_dir, db)
        tx = tx.cache()
        return shown(exact.exact_levelwise(tx, rel * n_of(tx), size).where(F.col("size") == size), "support")

    query(f"with {sql.base(db)} select itemset, support from ({sql.supports(size)}) where support > {rel} * (select n from n)", name)(q)


register_exact("q_exact_singletons", "order_brand", 1, 0.1)
register_exact("q_exact_pairs", "order_brand", 2, 0.02)
register_exact("q_exact_triples", "order_brand", 3, 0.004)
register_exact("q_exact_quads", "order_type", 4, 0.02)
register_exact("q_exact_doc_pairs", "doc_bench_en", 2, 0.5)

LEVELS = " union all ".join(f"select {k} as size, itemset, support from ({sql.supports(k)})" for k in (1, 2, 3))


@query(f"with {OT} select size, itemset, support from (select *, row_number() over (order by support desc, size, itemset) as r from ({LEVELS})) where r <= 20")
def q_exact_topk(spark, sf_dir):
    return exact.exact_topk(standin(spark, sf_dir, "order_type")[0].cache(), 20).select("size", key_of("itemset").alias("itemset"), "support")


@query(f"with {OT} select size, max(support) as best from ({LEVELS} union all select 4, * from ({sql.supports(4)}) union all select 5, * from ({sql.supports(5)})) where support >= 0.02 * (select n from n) group by size")
def q_max_support_profile(spark, sf_dir):
    tx = standin(spark, sf_dir, "order_type")[0].cache()
    return exact.max_support_profile(tx, 0.02 * n_of(tx), 5)


@query(f"with {OT}, y as (select size, max(support) as best from ({LEVELS}) group by size) select size, best, best - lag(best) over (order by size) as change, first_value(best) over (order by size) as top from y")
def q_profile_drop(spark, sf_dir):
    y = exact.max_support_profile(standin(spark, sf_dir, "order_type")[0].cache(), 1, 3)
    w = Window.orderBy("size")
    return y.select("size", "best", (F.col("best") - F.lag("best").over(w)).alias("change"), F.first("best").over(w).alias("top"))


@query(f"with {OB} select itemset, support from ({LEVELS}) where size <= 2 and support >= ceil(0.02 * (select n from n))")
def q_fpgrowth(spark, sf_dir):
    tx = standin(spark, sf_dir)[0].cache()
    return shown(exact.exact_fpgrowth(tx, 0.02 * n_of(tx), n_of(tx)).where("size <= 2"), "support")


@query(f"with {OB}, s as (select size, itemset, support, dense_rank() over (partition by size order by support desc) as place, row_number() over (partition by size order by support desc, itemset) as r from ({LEVELS})) select size, itemset, support, place from s where r <= 5")
def q_topk_per_size(spark, sf_dir):
    found = exact.exact_levelwise(standin(spark, sf_dir)[0].cache(), 0, 3).select("size", key_of("itemset").alias("itemset"), "support")
    w = Window.partitionBy("size").orderBy(F.desc("support"))
    ranked = found.withColumns({"place": F.dense_rank().over(w), "r": F.row_number().over(w.orderBy(F.desc("support"), "itemset"))})
    return ranked.where("r <= 5").drop("r")


KEPT = f"kept as (select cast(itemset as integer) as x, support from ({sql.supports(1)}) where support > 0.15 * (select n from n))"
KEPT2 = f"kept2 as (select a.item_id as a, b.item_id as b, count(*) as support from tx a join tx b on a.tid = b.tid and b.item_id > a.item_id group by 1, 2 having count(*) > 0.02 * (select n from n))"


@query(f"with {OB}, {KEPT} select a.x || '|' || b.x as itemset from kept a join kept b on a.x < b.x")
def q_pairs_candidates(spark, sf_dir):
    tx = standin(spark, sf_dir)[0].cache()
    return shown(candidates.next_candidates(exact.exact_levelwise(tx, 0.15 * n_of(tx), 1), 2))


@query(f"with {OB}, {KEPT2} select p.a || '|' || p.b || '|' || q.b as itemset from kept2 p join kept2 q on p.a = q.a and p.b < q.b join kept2 r on r.a = p.b and r.b = q.b")
def q_candidates_3(spark, sf_dir):
    tx = standin(spark, sf_dir)[0].cache()
    return shown(candidates.next_candidates(exact.exact_levelwise(tx, 0.02 * n_of(tx), 2).where("size = 2"), 3))


@query(f"with {OB}, {KEPT} select a.x || '|' || b.x as itemset, a.support + b.support as score from kept a join kept b on a.x < b.x")
def q_scores_2(spark, sf_dir):
    tx = standin(spark, sf_dir)[0].cache()
    level = exact.exact_levelwise(tx, 0.15 * n_of(tx), 1).withColumnRenamed("support", "noisy")
    return shown(candidates.score_candidates(candidates.next_candidates(level, 2), level, 2), "score")


@query(f"with {OB}, {KEPT2} select p.a || '|' || p.b || '|' || q.b as itemset, p.support + q.support + r.support as score from kept2 p join kept2 q on p.a = q.a and p.b < q.b join kept2 r on r.a = p.b and r.b = q.b")
def q_scores_3(spark, sf_dir):
    tx = standin(spark, sf_dir)[0].cache()
    level = exact.exact_levelwise(tx, 0.02 * n_of(tx), 2).where("size = 2").withColumnRenamed("support", "noisy")
    return shown(candidates.score_candidates(candidates.next_candidates(level, 3), level, 3), "score")


@query(f"with {sql.base('order_part')} select cast(l.item_id as varchar) as itemset, count(t.tid) as support from letters l left join tx t on t.item_id = l.item_id group by 1")
def q_counts_zero_filled(spark, sf_dir):
    tx, letters = standin(spark, sf_dir, "order_part")
    every = candidates.alphabet_candidates(letters)
    return shown(support.zero_filled(every, support.count_supports(tx, every, 1)), "support")


def register_strategy(strategy: str) -> None:
    def q(spark, sf_dir):
        tx, letters = standin(spark, sf_dir)
        pairs = candidates.next_candidates(candidates.alphabet_candidates(letters), 2)
        return shown(support.count_supports(tx, pairs, 2, strategy), "support")

    query(f"with {OB} {sql.supports(2)}", f"q_count_{strategy}")(q)


for _s in ("probe", "shuffle", "contain", "tree", "bitmap"):
    register_strategy(_s)


# measures: what is "reported" is every pair whose support in the random cut passes, "exact" those of all rows

REPORTED = f"cutdb as ({sql.cut(cap='3')}), exact as (select itemset, support from ({sql.supports(2)}) where support > 0.02 * (select n from n)), reported as (select itemset, support from ({sql.supports(2, 'cutdb')}) where support > 0.008 * (select n from n))"


def answers(spark, sf_dir):
    from privmine.operators.truncate import random_cut

    tx = standin(spark, sf_dir)[0].cache()
    n = n_of(tx)
    truth = exact.exact_levelwise(tx, 0.02 * n, 2).where("size = 2")
    return exact.exact_levelwise(random_cut(tx, 3), 0.008 * n, 2).where("size = 2"), truth, n, tx


COUNTS = "select -1 as size, (select count(*) from reported semi join exact using (itemset)) as hits, (select count(*) from reported) as out, (select count(*) from exact) as truth"
SCORE = "select size, hits, out, truth, case when out > 0 then hits / out else 0.0 end as precision, case when truth > 0 then hits / truth else 0.0 end as recall, 2.0 * hits / (out + truth) as f"


@query(f"with {OB}, {REPORTED} {SCORE} from ({COUNTS})")
def q_fscore(spark, sf_dir):
    reported, truth, _, _ = answers(spark, sf_dir)
    return metrics.score(reported, truth)


@query(f"with {OB}, {REPORTED} {SCORE} from ({COUNTS} union all select 2, hits, out, truth from ({COUNTS}))")
def q_fscore_by_size(spark, sf_dir):
    reported, truth, _, _ = answers(spark, sf_dir)
    return metrics.score(reported, truth, by_size=True)


@query(f"with {OB}, {REPORTED} select itemset from exact anti join reported using (itemset)")
def q_missing(spark, sf_dir):
    reported, truth, _, _ = answers(spark, sf_dir)
    return shown(truth.join(reported, "itemset", "left_anti"))


@query(f"with {OB}, {REPORTED} select itemset from reported anti join exact using (itemset)")
def q_spurious(spark, sf_dir):
    reported, truth, _, _ = answers(spark, sf_dir)
    return shown(reported.join(truth, "itemset", "left_anti"))


@query(f"with {OB}, {REPORTED} select itemset from exact except select itemset from reported")
def q_missing_except(spark, sf_dir):
    reported, truth, _, _ = answers(spark, sf_dir)
    return shown(truth.select("itemset").exceptAll(reported.select("itemset")))


@query(f"with {OB}, {REPORTED} select itemset from exact intersect select itemset from reported")
def q_hits_intersect(spark, sf_dir):
    reported, truth, _, _ = answers(spark, sf_dir)
    return shown(truth.select("itemset").intersect(reported.select("itemset")))


@query(f"with {OB} select size, itemset, support from ({LEVELS}) where size <= 2 and support > 0.02 * (select n from n)")
def q_levels_union(spark, sf_dir):
    tx = standin(spark, sf_dir)[0].cache()
    return exact.exact_levelwise(tx, 0.02 * n_of(tx), 2).select("size", key_of("itemset").alias("itemset"), "support")


@query(f"with {OB}, {REPORTED}, allp as ({sql.supports(2)}), m as (select count(*) as missing from allp anti join reported using (itemset) where support > 1.2 * 0.02 * (select n from n)), s as (select count(*) as spurious from reported where itemset not in (select itemset from allp where support >= 0.8 * 0.02 * (select n from n))) select missing, spurious, missing = 0 and spurious = 0 as ok from m, s")
def q_delta_approx(spark, sf_dir):
    reported, _, n, tx = answers(spark, sf_dir)
    every = exact.exact_levelwise(tx, 0.01 * n, 2).where("size = 2")
    return metrics.delta_approx(reported, every, 0.02 * n, 0.2)


@query(f"with {OB}, cutdb as ({sql.cut(cap='3')}) select (select sum(support) from ({sql.supports(2)})) as before, (select sum(support) from ({sql.supports(2, 'cutdb')})) as after")
def q_cut_loss(spark, sf_dir):
    from privmine.operators.truncate import random_cut

    tx, letters = standin(spark, sf_dir)
    pairs = candidates.next_candidates(candidates.alphabet_candidates(letters), 2)
    return metrics.cut_loss(tx, random_cut(tx, 3), pairs, 2)


# closed formulas: the query evaluates the library, the check the formula

def by_line(spark, sf_dir) -> list[tuple]:
    """(line, suppliers, a fiftieth of the rows) of every line number of lineitem."""
    lines = load(spark, sf_dir, "lineitem", "l_linenumber", "l_suppkey").groupBy("l_linenumber")
    return [tuple(r) for r in lines.agg(F.countDistinct("l_suppkey"), F.count(F.lit(1)) / F.lit(50.0)).collect()]


ROWS = "(select l_linenumber as line, count(distinct l_suppkey) as n, count(*) / 50.0 as minsup from lineitem group by 1) v"


def frame(spark, rows, schema):
    return spark.createDataFrame(rows, schema)


@query(f"select line, n, minsup, round((n * ln(2) + case when n < 1000 then ln(1 - pow(2.0, -n)) else 0 end + ln((1 - 0.5) / 0.5)) / (2 * 0.2 * minsup + 2), 9) as eps from {ROWS}")
def q_eps_bound(spark, sf_dir):
    return frame(spark, [(line, n, m, round(bounds.eps_lower_bound(n, m, 0.2, 0.5), 9)) for line, n, m in by_line(spark, sf_dir)], "line int, n long, minsup double, eps double")


@query(f"select line, n, minsup, round(6 / (0.2 * minsup) * ln(2 * n / 0.5), 9) as eps from {ROWS}")
def q_eps_sufficient(spark, sf_dir):
    return frame(spark, [(line, n, m, round(bounds.eps_sufficient(n, 6, m, 0.2, 0.5), 9)) for line, n, m in by_line(spark, sf_dir)], "line int, n long, minsup double, eps double")


@query(f"select line, n, m, cast(sum(c) as bigint) as itemsets from (select line, n, m, k, cast(round(list_product(list_transform(range(k), lambda j: (n - j) / cast(j + 1 as double)))) as bigint) as c from {ROWS}, (values (1), (2), (3)) s(m), range(1, 4) r(k) where k <= m) group by line, n, m")
def q_itemset_space(spark, sf_dir):
    return frame(spark, [(line, n, m, bounds.count_itemsets(n, m)) for line, n, _ in by_line(spark, sf_dir) for m in (1, 2, 3)], "line int, n long, m int, itemsets long")


@query("select h, s, cap, " + "case when s > cap then 0.0 when h <= cap then 1.0 else list_product(list_transform(range(s), lambda k: (cap - k) / cast(h - k as double))) end as survival from range(1, 13) a(h), range(1, 5) b(s), range(1, 9) c(cap)")
def q_survival(spark, sf_dir):
    return frame(spark, [(h, s, c, inference.survival(h, s, c)) for h in range(1, 13) for s in range(1, 5) for c in range(1, 9)], "h long, s long, cap long, survival double")


@query(f"with {OB}, {sql.histogram(15, None)}, {sql.CAP} " + " union all ".join(f"select {s} as size, {sql.retain(s)} as retain" for s in (1, 2, 3)))
def q_retain(spark, sf_dir):
    from privmine.operators.histogram import cardinality_histogram, choose_cap

    tx = standin(spark, sf_dir)[0].cache()
    n = n_of(tx)
    hist = {r["card"]: r["cnt"] / n for r in cardinality_histogram(tx, 15).collect()}
    return frame(spark, [(s, inference.retain(hist, s, choose_cap(hist))) for s in (1, 2, 3)], "size int, retain double")


ESTIMATED = f"{OT}, given as (select cast(item_id as varchar) as itemset, count(*) as noisy from tx group by 1)"


@query(f"with {ESTIMATED} select noisy, round(report_est, 4) as report_est, round(extend_est, 4) as extend_est from ({sql.estimates('given', '0.1', '7 / 12.0')})")
def q_estimates(spark, sf_dir):
    tx = standin(spark, sf_dir, "order_type")[0].cache()
    n = n_of(tx)
    found = [r["support"] for r in exact.singletons(tx).collect()]
    rows = [(x, round(inference.report_estimate(x, 0.1, n, 7 / 12), 4), round(inference.extend_estimate(x, 0.1, n, 7 / 12, 0.01), 4)) for x in found]
    return frame(spark, rows, "noisy long, report_est double, extend_est double")


#: Noisy values around the one whose plain estimate is the threshold, as far as either cutoff can lie from it.
NEAR = "m as (select part, n / part as minsup, n / part * 7 / 12.0 as middle from n, (values (20.0), (10.0), (4.0), (0.5)) p(part)), given as (select distinct cast(v as varchar) as itemset, v as noisy from (select unnest(generate_series(cast(greatest(0, floor(middle - sqrt(20 * middle) - 500)) as bigint), cast(least(n, ceil(middle + 500)) as bigint))) as v from m, n))"


@query(f"with {OT}, {NEAR}, e as ({sql.estimates('given', '0.1', '7 / 12.0')}) select m.minsup, (select min(noisy) from e where report_est >= m.minsup) as report_cut, (select min(noisy) from e where extend_est >= m.minsup) as extend_cut from m")
def q_cutoffs(spark, sf_dir):
    n = n_of(standin(spark, sf_dir, "order_type")[0])
    return frame(spark, [(n / part, *inference.cutoffs(n / part, 0.1, n, 7 / 12, 0.01)) for part in (20.0, 10.0, 4.0, 0.5)], "minsup double, report_cut long, extend_cut long")


@query("select mu, cast(floor((1 - sqrt(-2 * ln(0.01) / mu)) * mu) as bigint) as bound from (select cast(count(*) as double) as mu from lineitem group by l_quantity)")
def q_rho_bound(spark, sf_dir):
    means = load(spark, sf_dir, "lineitem", "l_quantity").groupBy("l_quantity").count().collect()
    return frame(spark, [(float(r["count"]), inference.rho_lower_bound(r["count"], 0.01)) for r in means], "mu double, bound long")


@query(f"select line, s, cap, n as d, least(cast(round(list_product(list_transform(range(s), lambda k: greatest(cap - k, 0) / cast(k + 1 as double)))) as bigint), n) as fan from range(1, 4) a(s), range(1, 41) b(cap), {ROWS}")
def q_sensitivity_bound(spark, sf_dir):
    return frame(spark, [(line, s, c, n, bounds.sensitivity_level(s, c, n)) for line, n, _ in by_line(spark, sf_dir) for s in range(1, 4) for c in range(1, 41)], "line int, s long, cap long, d long, fan long")