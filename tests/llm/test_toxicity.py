"""Toxicity: subword hashing against plain loops, held-out accuracy, odd inputs."""

import zlib

import numpy as np

SF = "/root/testdata/sf0.1"


def test_subwords_match_loops():
    from privmine.llm import toxicity as T

    words = ["a", "worthless", "...", "é漢🙂x", "abc", "abc"]
    word, bucket = T.subwords(words)
    counts = np.bincount(word, minlength=len(words))
    want = []
    for w in words:
        own = f"<{w.strip(T.EDGE) or w}>"
        want.append(sum(max(0, len(own) - n + 1) for n in T.NGRAMS) + 1)
    assert counts.tolist() == want
    assert sorted(bucket[word == 4]) == sorted(bucket[word == 5]) and len(set(bucket[word == 1])) > 15
    assert all(len(x) == 0 for x in T.subwords([]))


def test_held_out(spark):
    from privmine.llm.toxicity import op1_toxicity

    rows = op1_toxicity(spark, SF).collect()
    toxic = {r["doc_id"]: r["toxic"] for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    assert len(rows) == 10_000 and all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.5) for r in rows)
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) for r in rows)
    held = [(r["score"], toxic[r["doc_id"]]) for r in rows if r["held_out"] and r["doc_id"] in toxic]
    bad, good = np.array([s for s, t in held if t]), np.array([s for s, t in held if not t])
    assert (bad[:, None] > good[None]).mean() >= 0.95
    assert (bad >= 0.5).mean() >= 0.85 and (good >= 0.5).mean() <= 0.02


def test_odd_inputs(spark):
    from privmine.llm.toxicity import fit, score_texts, train

    df = spark.createDataFrame([(1, "you idiot " * 5, "x"), (2, None, "x"), (3, "", None), (None, " \n", "x"), (1, "you idiot " * 5, "x"), (5, "y" * 40_000, "z")], "doc_id long, text string, score string")
    model = train(["you idiot there", "you there", "fine day", "an idiot speaks"] * 3, [1, 0, 0, 1] * 3)
    got = score_texts(df, model).collect()
    by = {r["doc_id"]: r["score"] for r in got}
    assert len(got) == 6 and by[1] > 0.5 and by[2] == by[3] == by[None]
    assert score_texts(df.limit(0), model).count() == 0
    none = fit(df, spark.createDataFrame([], "doc_id long, quality int, toxic int"))
    assert all(0 <= r["score"] <= 1 for r in score_texts(df, none).collect())
