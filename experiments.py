"""All experiments with ten seeds each: python experiments.py SF_DIR [SEEDS] writes one JSON line a score."""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))


def main() -> None:
    from pyspark.sql import SparkSession

    from privmine.plans import workloads as w

    sf_dir, seeds = sys.argv[1], int(sys.argv[2]) if len(sys.argv) > 2 else 10
    only = sys.argv[3:]
    spark = SparkSession.builder.master(os.environ.get("SPARK_MASTER", "local[*]")).config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "4g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    runs = [
        ("cap", lambda: w.cap_sweep(spark, sf_dir, seeds=seeds)),
        ("cap", lambda: w.cap_sweep(spark, sf_dir, "cust_part", 0.025, (4, 13, 26, 54, 90), seeds)),
        ("cap", lambda: w.cap_sweep(spark, sf_dir, "doc_bench_en", 0.2, (4, 8, 16, 32, 64, 93, 140, 212), seeds)),
        ("no cut", lambda: w.no_cut(spark, sf_dir, seeds=seeds)),
        ("no cut", lambda: w.no_cut(spark, sf_dir, "order_supp", 0.04, seeds=seeds)),
        *[("ablation", lambda db=db, rel=rel: w.ablation(spark, sf_dir, db, rel, seeds=seeds)) for db, rel in (("order_brand", 0.02), ("order_type", 0.05), ("doc_bench_en", 0.7))],
        *[("pairs", lambda db=db, rel=rel: w.pairs(spark, sf_dir, db, rel, seeds)) for db, rel in (("order_brand", 0.02), ("doc_bench_en", 0.7))],
        *[("publish", lambda db=db, rel=rel, f=f: w.vs_publish(spark, sf_dir, db, rel, 2, f, seeds)) for db, rel, f in (("order_brand", 0.02, 5), ("order_type", 0.05, 6), ("doc_bench_en", 0.7, 10))],
        *[("threshold", lambda db=db, rels=rels: w.threshold_sweep(spark, sf_dir, db, rels, seeds=seeds)) for db, rels in (("order_type", (0.10, 0.05, 0.02)), ("order_brand", (0.10, 0.05, 0.02)))],
        *[("topk", lambda db=db, ks=ks, m=m: w.topk_sweep(spark, sf_dir, db, ks, m, seeds)) for db, ks, m in (("order_type", (10, 25, 50), 3), ("order_brand", (10, 25, 50, 100, 200), 2), ("cust_brand", (10, 25, 50, 100, 200), 2))],
        ("large k", lambda: w.large_k(spark, sf_dir, seeds=seeds)),
    ]
    for name, run in runs:
        if only and name not in only:
            continue
        begun = time.time()
        for row in run().orderBy("param", "method").collect():
            print(json.dumps(row.asDict() | {"seconds": round(time.time() - begun, 1)}), flush=True)
        spark.catalog.clearCache()


if __name__ == "__main__":
    main()
