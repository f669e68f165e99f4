"""Recall of the forest against numpy, order, ties and odd vectors."""

import numpy as np
import pytest

SCHEMA = "vec_id long, embedding array<float>, label int, id string, v string"


def frame(spark, rows):
    return spark.createDataFrame([(i, v, 0, "x", "y") for i, v in rows], SCHEMA)


def brute(rows, k=10):
    rows = [(i, np.array(v, np.float32).astype(float)) for i, v in rows if i is not None and v and None not in v and np.isfinite(v).all() and np.any(v)]
    out = {}
    for i, q in rows:
        if i % 100 == 0:
            near = sorted({(float(np.sqrt(((v - q) ** 2).sum())), j) for j, v in rows if j != i and len(v) == len(q)})[:k]
            out[i] = near
    return out


def test_recall(spark):
    from privmine.llm.prefix_forest import exact, op4_prefix_forest

    for sf in ("sf0.01", "sf0.1"):
        df = spark.read.parquet(f"/root/testdata/{sf}/embeddings.parquet")
        want = brute([(r["vec_id"], r["embedding"]) for r in df.collect()])
        got = {}
        for r in op4_prefix_forest(spark, f"/root/testdata/{sf}").collect():
            got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
        assert set(got) == set(want)
        hits = 0
        for q, found in got.items():
            found.sort()
            assert [r for r, _, _ in found] == list(range(1, 11))
            assert all(a[2] < b[2] or a[2] == b[2] and a[1] < b[1] for a, b in zip(found, found[1:]))
            hits += len({i for _, i, _ in found} & {j for _, j in want[q]})
        assert hits >= 0.9 * 10 * len(want)
        full = exact(df, df.where("vec_id % 100 = 0")).collect()
        assert {(r["query_id"], r["rank"]): r["vec_id"] for r in full} == {(q, n + 1): j for q, near in want.items() for n, (_, j) in enumerate(near)}


@pytest.mark.parametrize("scale", [0.0, 1.5])
def test_recall_in_several_shards(spark, scale):
    from privmine.llm.prefix_forest import nearest

    rng = np.random.default_rng(3)
    x = rng.normal(size=(3000, 24)) * np.exp(scale * rng.normal(size=(3000, 1)))
    rows = [(i, [float(y) for y in v]) for i, v in enumerate(x)]
    df = frame(spark, rows)
    want = brute(rows)
    got = nearest(df, df.where("vec_id % 100 = 0"), shard_rows=900).collect()
    hits = len({(r["query_id"], r["vec_id"]) for r in got} & {(q, j) for q, near in want.items() for _, j in near})
    assert hits >= 0.9 * sum(map(len, want.values()))


def test_odd_vectors(spark):
    from privmine.llm.prefix_forest import nearest

    same = [1.0, 2.0, 3.0]
    rows = [(i, same) for i in range(0, 40)] + [(50, None), (60, [0.0, 0.0, 0.0]), (70, [1.0, None, 2.0]), (80, [float("nan")] * 3), (90, [float("inf"), 0.0, 0.0]), (100, same), (200, [1.0, 2.0]), (300, [5.0, 5.0]), (None, same), (7, same), (400, [0.0, 0.0, 0.0]), (500, [])]
    df = frame(spark, rows)
    got = {}
    for r in nearest(df, df.where("vec_id % 100 = 0")).collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
    assert {q: [i for _, i, _ in sorted(x)] for q, x in got.items()} == {0: list(range(1, 11)), 100: list(range(10)), 200: [300], 300: [200]}
    assert got[200][0][2] == 5.0
    assert nearest(df.limit(0), df.limit(0)).count() == 0
