"""The methods from SQL: scalar functions, a table function and an aggregate."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from privmine.session import prepare

SCALARS = {
    "eps_lower_bound(n double, minsup double, delta double, eta double)": "(n * ln(2d) + ln((1 - eta) / eta)) / (2 * delta * minsup + 2)",
    "survival(h int, size int, cap int)": "case when size > cap then 0d when h <= cap then 1d else aggregate(sequence(0, size - 1), 1d, (p, k) -> p * (cap - k) / (h - k)) end",
    "keyed_uniform(k string)": "(cast(conv(substr(sha2(k, 256), 1, 13), 16, 10) as bigint) + 0.5d) / 4503599627370496d",
    "geo_noise(rate double, k string)": "cast(floor(-ln(keyed_uniform(concat(k, '|a'))) / rate) - floor(-ln(keyed_uniform(concat(k, '|b'))) / rate) as bigint)",
}


def register(spark: SparkSession) -> None:
    """Temporary functions: eps_lower_bound, survival, keyed_uniform, geo_noise, itemset_combinations, posterior_mean."""
    prepare(spark)
    for head, body in SCALARS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")

    @F.udtf(returnType="itemset array<int>")
    class ItemsetCombinations:
        def eval(self, items: list[int], size: int) -> Iterator[tuple]:
            for c in combinations(items or [], size):
                yield (list(c),)

    spark.udtf.register("itemset_combinations", ItemsetCombinations)

    @F.pandas_udf("double")
    def posterior_mean(noisy: pd.Series, rate: pd.Series, n: pd.Series) -> float:
        """Mean over a group of the posterior means of its noisy supports."""
        from privmine.plans.inference import report_estimate

        return float(sum(report_estimate(int(x), float(r), int(m), 1.0) for x, r, m in zip(noisy, rate, n)) / max(len(noisy), 1))

    spark.udf.register("posterior_mean", posterior_mean)


def itemsets_sql(spark: SparkSession, view: str, minsup: float, size: int) -> DataFrame:
    """Frequent itemsets of one size in plain SQL over a view (tid, items), through the table function."""
    return spark.sql(f"SELECT c.itemset, count(*) AS support FROM {view} t, LATERAL itemset_combinations(t.items, {size}) c GROUP BY c.itemset HAVING count(*) > {minsup}")
