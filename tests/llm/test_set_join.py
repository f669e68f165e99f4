"""The set join against all pairs."""

import re
from fractions import Fraction

import numpy as np
import pytest

SCHEMA = "doc_id long, text string, size string, id string"


def shingle_set(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
    if not words:
        return frozenset()
    return frozenset(tuple(words[i : i + 4]) for i in range(max(1, len(words) - 3)))


def all_pairs(rows):
    """(n_shingles, component, links) by id, comparing every pair of texts that share a shingle."""
    sets = [(i, shingle_set(t)) for i, t in rows]
    by, near = {}, {}
    for k, (_, s) in enumerate(sets):
        for x in s:
            by.setdefault(x, []).append(k)
    root = {i: i for i, _ in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for k, (i, s) in enumerate(sets):
        count = {}
        for x in s:
            for j in by[x]:
                if j > k:
                    count[j] = count.get(j, 0) + 1
        for j, o in count.items():
            if Fraction(100 * o) >= 85 * (len(s) + len(sets[j][1]) - o):
                near[i], near[sets[j][0]] = near.get(i, 0) + 1, near.get(sets[j][0], 0) + 1
                a, b = find(i), find(sets[j][0])
                root[max(a, b)] = min(a, b)
    return {i: (len(s), find(i), near.get(i, 0)) for i, s in sets}


def got(df, **more):
    from privmine.llm.set_join import join_sets

    return {r["doc_id"]: (r["n_shingles"], r["component_id"], r["n_links"]) for r in join_sets(df, **more).collect()}


def test_odd_texts(spark):
    texts = [None, "", " \n\t", "one", "ONE", "one two", "one two three", "a b c d", "A b\nc  d", "é É", "É É", "x " * 3000, "x " * 2999, "x\x0by", "x y"]
    df = spark.createDataFrame([(i, t, "s", "c") for i, t in enumerate(texts)], SCHEMA)
    assert got(df) == all_pairs(list(enumerate(texts)))
    assert got(df.limit(0)) == {}
    nulls = spark.createDataFrame([(None, "a b c d e", None, None), (4, "a b c d e", None, None), (4, "a b c d e", None, None), (9, "a b c d e", "q", "q")], SCHEMA)
    from privmine.llm.set_join import join_sets

    rows = join_sets(nulls).collect()
    assert len(rows) == 4 and {(r["doc_id"], r["component_id"]) for r in rows if r["doc_id"]} == {(4, 4), (9, 4)}


def copies(rng, n, length, base=None):
    """Texts that differ from a base in a few words, so that links chain and end."""
    base = base or [str(x) for x in rng.integers(0, 10**6, length)]
    out = []
    for _ in range(n):
        own = list(base)
        for at in rng.integers(0, len(own), int(rng.integers(0, max(2, length // 20)))):
            own[at] = f"w{rng.integers(10**6)}"
        cut = int(rng.integers(0, max(1, length // 8)))
        out.append(" ".join(own[cut:] if rng.random() < 0.3 else own))
    return out


@pytest.mark.parametrize("block", [2000, 7])
def test_against_all_pairs(spark, block):
    rng = np.random.default_rng(block)
    passage = " ".join(str(x) for x in rng.integers(0, 10**6, 60))
    texts = []
    for length in (5, 8, 10, 13, 20, 40, 90, 200, 700):
        texts += copies(rng, 25, length)
    texts += [passage + " " + " ".join(str(x) for x in rng.integers(0, 10**6, int(rng.integers(1, 60)))) for _ in range(60)]
    texts += texts[:20]
    order = rng.permutation(len(texts))
    rows = [(int(i) * 3, texts[k]) for i, k in enumerate(order)]
    df = spark.createDataFrame([(i, t, "s", "c") for i, t in rows], SCHEMA).repartition(5)
    assert got(df, block=block) == all_pairs(rows)


def test_given_documents(spark):
    df = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    assert got(df) == all_pairs([(r["doc_id"], r["text"]) for r in df.collect()])


def test_keep_one(spark):
    from privmine.llm.set_join import keep_one

    df = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    want = {i for i, (_, c, _) in all_pairs([(r["doc_id"], r["text"]) for r in df.collect()]).items() if i == c}
    kept = keep_one(df)
    assert kept.columns == df.columns and {r["doc_id"] for r in kept.collect()} == want


def test_components(spark):
    from privmine.llm.graph import components

    rng = np.random.default_rng(1)
    edges = [(int(a), int(b)) for a, b in rng.integers(0, 300, (220, 2))] + [(1000 + i, 1001 + i) for i in range(60)]
    root = {}

    def find(x):
        root.setdefault(x, x)
        while root[x] != x:
            x = root[x]
        return x

    for a, b in edges:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    found = {r["node"]: r["component"] for r in components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert found == {x: find(x) for x in {y for e in edges if e[0] != e[1] for y in e}}
    assert components(spark.createDataFrame([], "u long, v long")).count() == 0


def test_lists_are_read_by_position_only():
    """All pairs come out, and no more entries are read than lie behind a set and within its size bound."""
    import numpy as np

    from privmine.llm.set_join import linked

    rng = np.random.default_rng(3)
    base = np.sort(rng.choice(1 << 40, 400, replace=False).astype(np.uint64))
    sets = [np.sort(rng.choice(base, int(n), replace=False)) for n in rng.integers(40, 400, 150)]
    for k in range(40):  # near copies
        sets.append(np.sort(rng.permutation(sets[k])[: max(1, int(len(sets[k]) * 0.97))]))
    plain = {(i, j) for i in range(len(sets)) for j in range(i) if 100 * (o := len(np.intersect1d(sets[i], sets[j]))) >= 85 * (len(sets[i]) + len(sets[j]) - o)}
    read: list[int] = []
    assert {(max(i, int(j)), min(i, int(j))) for i, hit in linked(sets, read=read) for j in hit} == plain
    sizes = sorted(map(len, sets))
    whole = sum(len(s) * len(sets) for s in sets)  # every list from end to end
    bound = sum(n * sum(m <= n * 100 // 85 for m in sizes[i + 1 :]) for i, n in enumerate(sizes))
    assert sum(read) <= bound < whole / 2
    # copies that differ in one member: answers come from the set before
    read.clear()
    near = [np.sort(np.concatenate([base[:300], [np.uint64(1 << 50) + np.uint64(k)]])) for k in range(100)]
    assert sum(len(hit) for _, hit in linked(near, read=read)) == 100 * 99 // 2
    assert sum(read) < 100 * 300 * 4


def test_copies_are_not_listed_and_lone_texts_not_shuffled(spark, monkeypatch):
    """Only representatives get index lists, only texts with a candidate are shuffled, and lists are gone by then."""
    import time

    from privmine.llm import set_join

    rng = np.random.default_rng(11)
    rows = list(enumerate(copies(rng, 20, 60) + [" ".join(str(x) for x in rng.integers(0, 10**6, 50)) for _ in range(80)]))
    rows += [(1000 + k * 100 + i, t) for k in range(3) for i, t in rows]
    lists, verified, free, seen = set_join.index_lists, set_join.verified, set_join.free_shuffles, {}

    def shuffles():
        return set(map(int, re.findall(r"(\d+) ->", spark.sparkContext._jsc.sc().env().mapOutputTracker().shuffleStatuses().toString())))

    def spy_lists(texts, *more):
        seen["listed"], seen["before"] = texts.count(), shuffles()
        return lists(texts, *more)

    def spy_free(session):
        made, end = shuffles() - seen["before"], time.time() + 20  # files are deleted beside the query
        free(session)
        while shuffles() & made and time.time() < end:
            time.sleep(0.2)
        seen.setdefault("made", made), seen.setdefault("left", shuffles() & made)

    def spy_verified(members, *more):
        seen["plan"] = members._jdf.queryExecution().executedPlan().toString()
        return verified(members, *more)

    for name, spy in (("index_lists", spy_lists), ("verified", spy_verified), ("free_shuffles", spy_free)):
        monkeypatch.setattr(set_join, name, spy)
    df = spark.createDataFrame([(i, t, "s", "c") for i, t in rows], SCHEMA).repartition(5)
    assert got(df) == all_pairs(rows)
    assert seen["listed"] == len({shingle_set(t) for _, t in rows}) < len(rows) / 3
    assert "LeftSemi" in seen["plan"]
    assert seen["made"] and not seen["left"]
