"""Operators and miners on Spark against plain Python."""

import math
import random
from collections import Counter
from dataclasses import replace
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from privmine.functions.noise import NoiseSource
from privmine.operators import candidates, exact, histogram, metrics, miner, support, transactions, truncate
from privmine.operators.baselines.basis import bin_counts, cliques, noisy_bins, topk_basis
from privmine.operators.baselines.fixed_size import topk_fixed_size
from privmine.operators.baselines.publish import publish_then_mine, published
from privmine.plans import bounds
from privmine.plans.config import MinerConfig

SF = "/root/testdata/sf0.01"
NONE = NoiseSource("none")


def rows_of(n=400, items=9, seed=0):
    rng = random.Random(seed)
    return [(t, sorted(rng.sample(range(items), min(items, 1 + int(rng.expovariate(0.4)))))) for t in range(n)]


@pytest.fixture(scope="module")
def small(spark):
    data = rows_of()
    letters = spark.createDataFrame([(i, f"item{i}") for i in range(9)], "item_id int, item string")
    return data, spark.createDataFrame(data, "tid long, items array<int>").cache(), letters


def brute(data, minsup, max_size, strict=True):
    out = {}
    for size in range(1, max_size + 1):
        for c, n in Counter(c for _, r in data for c in combinations(r, size)).items():
            if n > minsup or n == minsup and not strict:
                out[c] = n
    return out


def as_dict(df, value="support"):
    return {tuple(r["itemset"]): r[value] for r in df.collect()}


def test_noise_is_the_same_on_driver_and_executors(spark):
    noise = NoiseSource("keyed", "42")
    got = spark.range(200).select("id", noise.geometric(0.013, "s", F.col("id")).alias("z"), noise.laplace(0.5, "s", F.col("id")).alias("l")).repartition(7).collect()
    assert all(r["z"] == noise.draw(0.013, "s", r["id"]) for r in got)
    assert abs(sum(r["l"] for r in got) / 200) < 1


def test_noise_mean_absolute_value(spark):
    z = spark.range(100_000).select(F.avg(F.abs(NoiseSource("keyed", "42").geometric(0.013, "s", F.col("id"))))).first()[0]
    assert z == pytest.approx(76.94, abs=1.0)


def test_transactions(spark):
    letters = transactions.alphabet(spark.createDataFrame([("b",), ("a",), ("c",), (None,), ("a",)], "item string"))
    assert {r["item"]: r["item_id"] for r in letters.collect()} == {"a": 0, "b": 1, "c": 2}
    pairs = spark.createDataFrame([(1, "b"), (1, "a"), (1, "b"), (2, "z"), (3, "c"), (None, "a"), (4, None)], "tid long, item string")
    tx = {r["tid"]: r["items"] for r in transactions.build_transactions(pairs, letters, spark.createDataFrame([(1,), (2,), (3,)], "tid long")).collect()}
    assert tx == {1: [0, 1], 2: [], 3: [2]}
    dirty = spark.createDataFrame([(1, [3, 1, 1, None, 99]), (2, None)], "tid long, items array<int>")
    assert [r["items"] for r in transactions.validate_transactions(dirty, 5).orderBy("tid").collect()] == [[1, 3], []]


def test_measured_histograms(spark):
    tx, letters = transactions.standin(spark, SF, "order_brand")
    hist = {r["card"]: r["cnt"] for r in histogram.cardinality_histogram(tx, 12).collect()}
    assert [hist[k] for k in range(1, 13)] == [1211, 2421, 3352, 3231, 2249, 1349, 588, 234, 86, 19, 3, 0]
    frac = {k: v / 14743 for k, v in hist.items()}
    assert histogram.choose_cap(frac) == 6
    row = transactions.profile(tx, letters).first()
    assert (row["n"], row["n_items"], row["max_card"]) == (14743, 25, 11)


def test_cuts(spark, small):
    data, tx, _ = small
    cut = {r["tid"]: r["items"] for r in truncate.random_cut(tx, 3).collect()}
    again = {r["tid"]: r["items"] for r in truncate.random_cut(tx.repartition(9), 3).collect()}
    assert cut == again
    for t, r in data:
        assert len(cut[t]) == min(3, len(r)) and set(cut[t]) <= set(r)
    assert "Exchange" not in truncate.random_cut(spark.read.parquet(f"{SF}/lineitem.parquet").select(F.col("l_orderkey").alias("tid"), F.array("l_linenumber").alias("items")), 3)._jdf.queryExecution().executedPlan().toString()
    pairs = tx.select("tid", F.explode("items").alias("item_id"))
    long = {}
    for r in truncate.random_cut_pairs(pairs, 3).collect():
        long.setdefault(r["tid"], []).append(r["item_id"])
    assert {t: sorted(x) for t, x in long.items()} == cut
    plan = truncate.random_cut_pairs(pairs, 3)._jdf.queryExecution().executedPlan().toString()
    assert "WindowGroupLimit" in plan


def test_random_cut_is_uniform(spark):
    tx = spark.range(6000).select(F.col("id").alias("tid"), F.lit([0, 1, 2, 3, 4]).alias("items"))
    counts = Counter(x for r in truncate.random_cut(tx, 2).collect() for x in r["items"])
    assert all(abs(counts[x] - 2400) < 200 for x in range(5))


def test_greedy_cut_on_spark(spark, small):
    data, tx, _ = small
    scored = [(c, 5 + sum(c)) for c in combinations(range(6), 2)]
    kernel = truncate.GreedyCut(scored, 3)
    got = {r["tid"]: r["items"] for r in truncate.greedy_cut(tx, scored, 3).collect()}
    assert got == {t: kernel.cut([x for x in r if x < 6]) for t, r in data}


def test_candidates(spark):
    kept = spark.createDataFrame([([0, 1], 9), ([0, 2], 8), ([1, 2], 7), ([1, 3], 6)], "itemset array<int>, noisy long")
    found = candidates.next_candidates(kept, 3)
    assert [r["itemset"] for r in found.collect()] == [[0, 1, 2]]
    assert as_dict(candidates.score_candidates(found, kept, 3), "score") == {(0, 1, 2): 24}


def test_candidates_on_the_driver_are_those_of_the_joins(spark, small):
    data, _, _ = small
    for size in (2, 3, 4):
        kept = {c: n for c, n in brute(data, 25, size - 1).items() if len(c) == size - 1}
        frame = spark.createDataFrame([(list(c), n) for c, n in kept.items()], "itemset array<int>, noisy long")
        want = as_dict(candidates.score_candidates(candidates.next_candidates(frame, size), frame, size), "score")
        assert dict(candidates.generate(kept, size)) == want


@pytest.mark.parametrize("size", [1, 2, 3])
def test_counting_strategies_agree(spark, small, size):
    data, tx, _ = small
    some = list(combinations(range(9), size))[::2]
    frame = spark.createDataFrame([(list(c),) for c in some], "itemset array<int>")
    want = {c: n for c, n in brute(data, 0, size).items() if c in set(some)}
    for strategy in ("probe", "shuffle", "contain", "tree", "bitmap", "auto"):
        assert as_dict(support.count_supports(tx, frame, size, strategy)) == want, strategy
    assert len(as_dict(support.zero_filled(frame, support.count_supports(tx, frame, size)))) == len(some)


def test_exact_miners(spark, small):
    data, tx, _ = small
    assert as_dict(exact.exact_levelwise(tx, 20, 4)) == brute(data, 20, 4)
    assert as_dict(exact.exact_levelwise(tx, 21, 9, strict=False)) == as_dict(exact.exact_fpgrowth(tx, 21, len(data)))
    top = [r["support"] for r in exact.exact_topk(tx, 12).collect()]
    assert top == sorted(brute(data, 0, 9).values(), reverse=True)[:12]
    profile = {r["size"]: r["best"] for r in exact.max_support_profile(tx, 5, 4).collect()}
    assert profile == {s: max(n for c, n in brute(data, 0, 4).items() if len(c) == s) for s in profile}
    assert exact.exact_levelwise(tx.limit(0), 1).count() == 0


def test_anchors(spark):
    tx, _ = transactions.standin(spark, SF, "order_type")
    rows = exact.exact_levelwise(tx, 0.05 * 14743, 6).groupBy("size").agg(F.count(F.lit(1)).alias("n"), F.max("support").alias("b")).collect()
    assert {r["size"]: (r["n"], r["b"]) for r in rows} == {1: (6, 7559), 2: (15, 3772), 3: (20, 1864), 4: (15, 870)}


def test_private_miner_without_noise_is_exact(spark, small):
    data, tx, letters = small
    cfg = MinerConfig(minsup=30, noise=NONE, cap=9, card_max=9, thresholds="single")
    assert as_dict(miner.mine_bounded(tx, letters, 3, cfg).reported, "noisy") == brute(data, 30, 3, strict=False)
    deep = miner.mine_private(tx, letters, replace(cfg, size_limit=6))
    assert deep.depth == max(len(c) for c in brute(data, 30, 9))
    assert as_dict(deep.reported, "noisy") == brute(data, 30, 9, strict=False)


def test_ledgers(spark, small):
    _, tx, letters = small
    for cfg in (MinerConfig(minsup=40), MinerConfig(minsup=40, cut="random", recut="once", thresholds="single"), MinerConfig(minsup=40, cut="none", card_max=9)):
        out = miner.mine_bounded(tx, letters, 2, replace(cfg, card_max=9))
        out.ledger.assert_within(1.0)
        assert out.ledger.spent == pytest.approx(1.0)
    single = miner.mine_singletons(tx, letters, MinerConfig(minsup=40, card_max=9))
    assert [e[2] for e in single.ledger.entries] == pytest.approx([0.05, 0.95])
    top = miner.mine_topk(tx, letters, 10, MinerConfig(card_max=9, max_size=2))
    assert top.itemsets.count() <= 10 and top.ledger.spent <= 1.0 + 1e-9
    assert top.ledger.frame(spark).count() == len(top.ledger.entries)


def test_results_do_not_depend_on_partitioning(spark, small):
    _, tx, letters = small
    cfg = MinerConfig(minsup=60, card_max=9, noise=NoiseSource("keyed", "1"))
    a, b = (as_dict(miner.mine_bounded(t, letters, 2, cfg).itemsets, "noisy") for t in (tx, tx.repartition(11)))
    assert a == b and a


def test_level_sensitivity(spark, small):
    """Removing a transaction changes a level's counts by its fan at most."""
    data, _, _ = small
    scored = [(c, 10) for c in combinations(range(9), 2)]
    kernel = truncate.GreedyCut(scored, 4)
    fan = bounds.sensitivity_level(2, 4, len(scored))
    assert all(math.comb(len(kernel.cut(r)), 2) <= fan for _, r in data)


def test_dual_thresholds_recall(spark):
    """Over seeds: two thresholds find more than one, and a cut more than none."""
    tx, letters = transactions.standin(spark, SF, "order_brand")
    tx = tx.cache()
    truth = exact.exact_levelwise(tx, 0.02 * 14743, 2).cache()

    def recall(**more):
        total = 0.0
        for seed in range(3):
            cfg = MinerConfig(rel_minsup=0.02, card_max=25, noise=NoiseSource("keyed", str(seed)), **more)
            total += metrics.score(miner.mine_bounded(tx, letters, 2, cfg).reported, truth).first()["f"]
        return total / 3

    dual, single, uncut = recall(cut="random"), recall(cut="random", thresholds="single"), recall(cut="none", thresholds="single")
    assert dual > single and dual > uncut


def test_scores(spark):
    one = spark.createDataFrame([([1],), ([2],), ([3],)], "itemset array<int>")
    two = spark.createDataFrame([([2],), ([3],), ([4],), ([5, 6],)], "itemset array<int>")
    row = metrics.score(one, two).first()
    assert (row["precision"], row["recall"], row["f"]) == pytest.approx((2 / 3, 1 / 2, 4 / 7))
    assert metrics.score(one.limit(0), two).first()["f"] == 0 and metrics.score(one.limit(0), two.limit(0)).first()["f"] == 1
    assert {r["size"]: r["truth"] for r in metrics.score(one, two, by_size=True).collect()} == {-1: 4, 1: 3, 2: 1}
    supports = spark.createDataFrame([([1], 100), ([2], 80), ([7], 130)], "itemset array<int>, support long")
    row = metrics.delta_approx(one, supports, 100, 0.2).first()
    assert (row["missing"], row["spurious"], row["ok"]) == (1, 1, False)
    assert metrics.usefulness(spark.createDataFrame([(True,), (False,)], "ok boolean"), 0.5).first()["useful"]


def test_basis_sets(spark, small):
    data, tx, _ = small
    assert sorted(cliques([1, 2, 3, 4, 9], [(1, 2), (1, 3), (2, 3), (3, 4)], 3)) == sorted(cliques([1, 2, 3, 4, 9], [(1, 2), (1, 3), (2, 3), (3, 4)], 3))
    bases = [(0, 1, 2), (3, 8)]
    want = Counter((b, sum(1 << k for k, x in enumerate(own) if x in r)) for _, r in data for b, own in enumerate(bases))
    assert {(r["basis"], r["mask"]): r["cnt"] for r in bin_counts(tx, bases).collect()} == dict(want)
    assert noisy_bins(tx, bases, 1.0, NONE).count() == 12
    top = topk_basis(tx, 12, 1.0, NONE, rank="exact")
    assert all(brute(data, 0, 6).get(tuple(r["itemset"]), 0) == r["noisy"] for r in top.collect()) and top.count() == 12
    assert topk_basis(tx, 12, 1.0, NoiseSource(), max_len=4).count() > 0


def test_fixed_size_and_publishing(spark, small):
    data, tx, _ = small
    top = topk_fixed_size(tx, 9, 2, 5, 1.0, NONE)
    assert [r["noisy"] for r in top.collect()] == sorted((n for c, n in brute(data, 0, 2).items() if len(c) == 2), reverse=True)[:5]
    assert topk_fixed_size(tx, 9, 2, 5, 1.0, NoiseSource()).count() == 5
    cells = published(tx, 9, 1e6, NONE, fanout=3, multiple=0.0)
    assert Counter({tuple(r["items"]): r["n"] for r in cells.collect()}) == Counter(tuple(r) for _, r in data)
    mined, rows = publish_then_mine(tx, 9, 20, 1e6, NONE, fanout=3, max_size=2)
    assert as_dict(mined) == brute(data, 20, 2) and rows == len(data)
    _, left = publish_then_mine(tx, 9, 20, 0.5, NoiseSource(), fanout=3, max_size=2)
    assert left < len(data)


def test_edges(spark):
    letters = spark.createDataFrame([(0, "a"), (1, "b")], "item_id int, item string")
    for data in ([], [(1, [0])], [(1, [])]):
        tx = spark.createDataFrame(data, "tid long, items array<int>")
        assert miner.mine_bounded(tx, letters, 2, MinerConfig(minsup=1000, card_max=3)).reported.count() == 0
    one = spark.createDataFrame([(1, [0, 1])], "tid long, items array<int>")
    assert miner.mine_bounded(one, letters, 3, MinerConfig(minsup=0, card_max=1, cap=1)).ledger.spent <= 1


def test_cut_database_and_local_rule(spark, small):
    data, tx, _ = small
    cut, cap, hist = truncate.cut_database(tx, 1e6, 9, NoiseSource("keyed", "3"))
    sizes = sorted(len(r) for _, r in data)
    assert cap == sizes[math.ceil(0.85 * len(sizes)) - 1] and len(hist) == 9
    assert all(len(r["items"]) <= cap for r in cut.collect())
    with pytest.raises(ValueError):
        truncate.apply_local(tx, lambda df: df.groupBy("tid").agg(F.first("items").alias("items")))


def test_removing_a_row_changes_only_its_image(spark, small):
    data, tx, _ = small
    scored = [(c, 5 + sum(c)) for c in combinations(range(9), 2)]
    for cut in (lambda df: truncate.random_cut(df, 3), lambda df: truncate.greedy_cut(df, scored, 3)):
        whole = {r["tid"]: r["items"] for r in cut(tx).collect()}
        part = {r["tid"]: r["items"] for r in cut(tx.where("tid <> 17")).collect()}
        whole.pop(17)
        assert part == whole


def test_empirical_privacy(spark):
    """Odds of a noisy count's values on neighbouring databases stay within e^eps."""
    eps, noise = 0.7, NoiseSource("keyed", "9")
    one = Counter(3 + noise.draw(eps, "e", k) for k in range(120_000))
    two = Counter(4 + noise.draw(eps, "f", k) for k in range(120_000))
    for value in range(0, 8):
        assert one[value] / two[value] <= math.exp(eps) * 1.15 and two[value] / one[value] <= math.exp(eps) * 1.15


def test_two_releases_share_no_noise(spark, small):
    """Two neighbouring databases: the difference of their releases is not that of their counts."""
    data, tx, letters = small
    cfg = MinerConfig(minsup=-1000, card_max=9, cap=4, thresholds="single", cut="random", recut="once")
    runs = [as_dict(miner.mine_singletons(t, letters, cfg).itemsets, "noisy") for t in (tx, tx.where("tid > 2"), tx)]
    assert all(len(r) == 9 for r in runs) and runs[0] != runs[2]
    support = Counter(x for t, r in data if t <= 2 for x in r)
    assert any(runs[0][c] - runs[1][c] != support[c[0]] for c in runs[0])
    keyed = NoiseSource("keyed", "5")
    assert keyed.for_release() == keyed and keyed.for_release("a") == keyed.for_release("a") != keyed.for_release("b")
    assert NoiseSource().kind == "secure" and NoiseSource().seed != NoiseSource().seed


def test_without_a_cut_rows_are_no_longer_than_the_noise_covers(spark, small):
    _, tx, letters = small
    cfg = MinerConfig(minsup=1, card_max=2, noise=NONE, cut="none", thresholds="single")
    out = miner.mine_bounded(tx, letters, 2, cfg)
    assert sum(as_dict(out.itemsets.where("size = 1"), "noisy").values()) <= 2 * tx.count()
    assert sum(as_dict(out.itemsets.where("size = 2"), "noisy").values()) <= tx.count()


def test_numbering_by_ranges_is_the_same(spark):
    items = spark.range(5000).select(F.sha2(F.col("id").cast("string"), 256).alias("item")).unionByName(spark.createDataFrame([(None,), ("a",)], "item string"))
    assert sorted(map(tuple, transactions.alphabet(items).collect())) == sorted(map(tuple, transactions.alphabet(items, large=True).collect()))
    assert transactions.alphabet(items.limit(0), large=True).count() == 0


def test_baselines_book_and_draw_what_they_should(spark, small):
    from privmine.plans.budget import BudgetLedger

    data, tx, _ = small
    ledgers = [BudgetLedger(1.0) for _ in range(3)]
    topk_basis(tx, 12, 1.0, NoiseSource(), max_len=4, ledger=ledgers[0])
    drawn = topk_fixed_size(tx, 9, 2, 20, 1.0, NONE, gamma=1e9, ledger=ledgers[1])
    published(tx, 9, 1.0, NoiseSource(), fanout=3, ledger=ledgers[2])
    assert all(x.spent == pytest.approx(1.0) for x in ledgers)
    # whatever way a pair was drawn, its support is counted
    assert all(brute(data, 0, 2)[c] == n for c, n in as_dict(drawn, "noisy").items())
    keyed = as_dict(topk_fixed_size(tx, 9, 2, 20, 1e4, NoiseSource("keyed", "3"), gamma=300.0), "noisy")
    assert len(keyed) == 20 and all(abs(brute(data, 0, 2).get(c, 0) - n) <= 2 for c, n in keyed.items())


def test_empty_groups_are_published_too(spark):
    """With 20 items in two levels: their number is binomial, and no group says whether it has rows."""
    from privmine.operators.baselines import publish

    tx = spark.createDataFrame([(i, [0, 1]) for i in range(50)], "tid long, items array<int>")
    n = 0
    for seed in range(12):
        cells = {tuple(r["items"]): r["n"] for r in published(tx, 6, 0.6, NoiseSource("keyed", str(seed)), fanout=6, multiple=0.5).collect()}
        assert (0, 1) in cells and all(0 <= x < 6 for c in cells for x in c)
        n += len(cells) - 1
    # 62 empty groups, a threshold of ln(63) / 0.6
    a = math.exp(-0.6)
    want = 12 * 62 * a ** math.ceil(publish.threshold(63, 0.6, 0.5)) / (1 + a)
    assert abs(n - want) <= 5 * math.sqrt(want)


def test_items_without_rows_pass_by_the_same_law(spark):
    tx = spark.createDataFrame([(i, [0, 1]) for i in range(40)], "tid long, items array<int>")
    letters = spark.range(20_000).select(F.col("id").cast("int").alias("item_id"), F.col("id").cast("string").alias("item"))
    cfg = MinerConfig(minsup=12, card_max=2, cap=2, cut="random", recut="once", thresholds="single", noise=NoiseSource("keyed", "4"))
    each, lazy = (as_dict(miner.mine_bounded(tx, letters, 1, replace(cfg, zero_cells=z)).itemsets, "noisy") for z in ("each", "lazy"))
    assert {c: n for c, n in each.items() if c in ((0,), (1,))} == {c: n for c, n in lazy.items() if c in ((0,), (1,))}
    a = math.exp(-0.95 / 2)
    want = 19_998 * a**12 / (1 + a)
    assert all(abs(len(x) - 2 - want) < 5 * math.sqrt(want) and min(x.values()) >= 12 for x in (each, lazy))


def test_sizes_are_not_capped(spark, small, monkeypatch):
    from privmine.operators.baselines import basis
    from privmine.plans.budget import BudgetLedger

    data, tx, letters = small
    every = sorted(brute(data, 0, 9).values(), reverse=True)
    for k in (200, 10_000):  # there are 129 sets of up to three items, and 511 of all sizes
        kth = miner.private_kth(tx, letters, k, MinerConfig(card_max=9, noise=NONE), 0.1, BudgetLedger(1.0))
        assert kth == (every[k - 1] if k <= len(every) else 0)
    ten = spark.createDataFrame([(i, list(range(10))) for i in range(50)], "tid long, items array<int>")
    names = spark.createDataFrame([(i, str(i)) for i in range(10)], "item_id int, item string")
    assert miner.private_depth(ten, names, MinerConfig(card_max=10, noise=NONE), 0.1, BudgetLedger(1.0), 30) == 10
    # four items that 50 have together are 15 sets, so the fifth item is not among the 15 best
    rows = [(i, [0, 1, 2, 3]) for i in range(50)] + [(50 + i, [4]) for i in range(40)]
    seen = []
    monkeypatch.setattr(basis, "noisy_bins", lambda tx, bases, *a, own=basis.noisy_bins: seen.append(bases) or own(tx, bases, *a))
    assert basis.topk_basis(spark.createDataFrame(rows, "tid long, items array<int>"), 15, 1.0, NONE, rank="exact").count() == 15
    assert seen == [[(0, 1, 2, 3)]]


def test_exact_supports_are_counted_once(spark, monkeypatch):
    """A second search on a cached database starts no count; rows without items and null rows fall in the empty bin."""
    from privmine.operators.baselines import basis

    tx = spark.createDataFrame([(i, [x for x in range(6) if (i + x) % (x + 2) == 0]) for i in range(200)], "tid long, items array<int>").cache()
    joined = exact.exact_levelwise(tx, 5, 3, strategy="tree")
    rows = lambda df: sorted((r["size"], tuple(r["itemset"]), r["support"]) for r in df.collect())
    assert rows(exact.exact_levelwise(tx, 5, 3)) == rows(joined)
    monkeypatch.setattr(exact, "count_by_tree", None)
    monkeypatch.setattr(exact, "singletons", None)
    assert rows(exact.exact_levelwise(tx, 5, 3)) == rows(joined)
    bins = basis.bin_counts(spark.createDataFrame([(1, [0, 2]), (2, []), (3, None)], "tid long, items array<int>"), [(0, 1, 2)])
    assert {(r["mask"], r["cnt"]) for r in bins.collect()} == {(5, 1), (0, 2)}


def test_empty_groups_under_a_parent_with_more_groups_than_a_float_holds(spark):
    from privmine.operators.baselines import publish

    assert publish.mean_passing(1 << 70, 40, 0.5) == pytest.approx((1 << 70) * math.exp(-20) / (1 + math.exp(-0.5)))
    wide = spark.createDataFrame([(",".join(map(str, range(150))), 1)], "parent string, occupied long")  # 1023 ** 150 - 1 empty groups
    drawn = publish.phantoms(wide, 10, 15_000, 10, 0.5, 2.0, NoiseSource("keyed", "1"), "empty").collect()
    assert all(len(r["cell"].split(",")) >= 150 for r in drawn)


def test_many_rows_are_counted_as_single_ones_are():
    import numpy as np
    import pyarrow as pa

    from privmine.operators.support import Levels

    rng = random.Random(3)
    for size in (1, 2, 3, 4):
        some = rng.sample(list(combinations(range(3, 21, 2), size)), 9)
        rows = [None if k % 11 == 0 else sorted(rng.sample(range(24), rng.randrange(14))) for k in range(60)]
        levels = Levels(some)
        total = np.zeros(len(levels.codes[-1]), np.int64)
        for at in (0, 25):  # a column may be a slice
            levels.count(pa.array(rows, pa.list_(pa.int32())).slice(at, 25 if not at else 35), total)
        assert total[levels.node_of].tolist() == [sum(1 for r in rows if r and set(c) <= set(r)) for c in some]


def test_runs_of_an_experiment_go_side_by_side(spark, monkeypatch):
    from threading import Barrier

    from privmine.plans import workloads

    both = Barrier(2, timeout=60)  # breaks if one run waits for the end of the other

    def run(seed):
        def score(method):
            both.wait()
            return [spark.createDataFrame([("w", "db", method, "1", -1, 1.0, 0.5, float(seed))], "workload string, db string, method string, param string, size int, precision double, recall double, f double")]

        yield lambda: score("a")
        yield lambda: score("b")

    rows = {r["method"]: r for r in workloads.over(2, run).collect()}
    assert sorted(rows) == ["a", "b"] and all(r["f"] == 0.5 and r["f_sd"] == 0.5 and r["recall"] == 0.5 for r in rows.values())

    def broken(seed):
        yield lambda: 1 / 0

    with pytest.raises(ZeroDivisionError):
        workloads.over(2, broken)


def test_many_rows_are_cut_as_single_ones_are(spark, monkeypatch):
    import numpy as np

    rng = random.Random(4)
    for cells in (10, 1 << 20):
        monkeypatch.setattr(truncate, "CELLS", cells)
        for refresh in ("compound", "rebase"):
            for overflow in ("skip", "partial"):
                for size in (1, 2, 3):
                    every = list(combinations(range(2, 20, 2), size))
                    scored = [(c, rng.randint(-2, 9)) for c in rng.sample(every, min(len(every), 30))]
                    kernel = truncate.GreedyCut(scored, rng.randint(1, 5), refresh, overflow)
                    items = sorted(kernel.holders)
                    rows = [r for r in (sorted(rng.sample(items, rng.randint(0, len(items)))) for _ in range(30)) if len(r) > kernel.cap]
                    held = np.array([[x in r for x in items] for r in rows]).reshape(len(rows), len(items))
                    assert [[x for x, kept in zip(items, own) if kept] for own in kernel.cut_many(held)] == [kernel.cut(r) for r in rows]


def test_runs_on_a_cached_database_share_its_random_cut(spark, small):
    _, tx, _ = small
    one = truncate.shared_cut(tx, 2, "s")
    assert truncate.shared_cut(tx, 2, "s") is one and one.is_cached
    assert sorted(map(tuple, one.collect())) == sorted(map(tuple, truncate.random_cut(tx, 2, "s").collect()))
    assert truncate.shared_cut(tx, 3, "s") is not one and truncate.shared_cut(tx, 4, "s") is not one
    assert not one.is_cached  # two are kept


def test_pairs_make_their_database_once(spark, monkeypatch):
    from privmine.plans import workloads

    made, init = [], workloads.Bench.__init__
    monkeypatch.setattr(workloads.Bench, "__init__", lambda self, *args: (made.append(args[2]), init(self, *args))[1])
    rows = workloads.pairs(spark, "/root/testdata/sf0.001", "order_brand", 0.02, seeds=1).collect()
    assert made == ["order_brand"]
    assert sorted(r["method"] for r in rows) == sorted([*workloads.GRID, "per-size top-k"]) and all(r["size"] == 2 for r in rows)
