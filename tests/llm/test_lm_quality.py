"""Modified Kneser-Ney in Spark against a plain Python version, both ways of scoring, verdicts."""

import math
from collections import Counter, defaultdict

from pyspark.sql import functions as F

SCHEMA = "doc_id long, text string, lang string, surprise string, kept string"


def in_units(text):
    """Characters outside the basic plane as their two code units."""
    raw = text.encode("utf-16-le")
    return "".join(chr(raw[i] + 256 * raw[i + 1]) for i in range(0, len(raw), 2))


def plain_model(texts, order=4):
    """log p of a 4-gram, from dictionaries."""
    padded = ["\x02" * 3 + t + "\x03" for t in texts]
    counts = {order: Counter(p[i - 3 : i + 1] for p in padded for i in range(3, len(p)))}
    for k in range(order - 1, 0, -1):
        counts[k] = Counter(g[1:] for g in counts[k + 1])
    cuts, total, kinds = {}, {}, {}
    for k, c in counts.items():
        n = [sum(v == i for v in c.values()) for i in (1, 2, 3, 4)]
        y = n[0] / (n[0] + 2 * n[1]) if n[0] + 2 * n[1] else 0.5
        raw = [i + 1 - (i + 2) * y * n[i + 1] / n[i] if n[i] else 0.5 * (i + 1) for i in range(3)]
        cuts[k] = [min(max(d, 0.05), i + 0.95) for i, d in enumerate(raw)]
        total[k], kinds[k] = Counter(), defaultdict(float)
        for g, v in c.items():
            total[k][g[:-1]] += v
            kinds[k][g[:-1]] += cuts[k][min(v, 3) - 1]

    def p(g):
        k = len(g)
        if k == 0:
            return 1 / (len(counts[1]) + 1)
        lower = p(g[1:])
        if not total[k][g[:-1]]:
            return lower
        v = counts[k][g]
        return (max(v - cuts[k][min(v, 3) - 1], 0) if v else 0) / total[k][g[:-1]] + kinds[k][g[:-1]] / total[k][g[:-1]] * lower

    return lambda t: sum(math.log(p(s[i - 3 : i + 1])) for s in ["\x02" * 3 + t + "\x03"] for i in range(3, len(s)))


GOOD = ["the cat sat on the mat", "a cat and a dog sat", "the dog ran to the mat", "cats and dogs and mats", "the the the", "on a mat sat a cat"]
ODD = ["", None, "zzz ### $$$", "the cat", "x" * 20_000, "the cat", "ein Hund", "漢字 🙂"]


def frame(spark):
    rows = [(i, t, "en", "a", "b") for i, t in enumerate(GOOD)] + [(100 + i, t, "de" if t == "ein Hund" else "en", None, "b") for i, t in enumerate(ODD)] + [(200, "the cat", None, None, None), (103, "the cat", "en", "twice", None), (None, "the cat", "en", None, None)]
    return spark.createDataFrame(rows, SCHEMA), spark.createDataFrame([(i, 1, 0) for i in range(len(GOOD))] + [(100, 0, 0)], "doc_id long, quality int, toxic int")


def trained(docs, labels):
    from privmine.llm.lm_quality import held_out

    return [r["text"] for r in docs.join(labels.where("quality = 1"), "doc_id", "left_semi").where(~held_out()).collect()]


def sums(docs, labels, **options):
    """Each row's sums, with its text."""
    from privmine.llm.lm_quality import Likelihood, language, row_keys

    first, second = row_keys()
    known = docs.select(first.alias("first"), second.alias("second"), language(), F.coalesce("text", F.lit("")).alias("text")).distinct().drop("lang")
    out = Likelihood(docs, labels, **options).sums().join(known, ["first", "second"]).collect()
    assert len(out) == docs.count()
    return out


def test_verdicts(spark):
    from privmine.llm.lm_quality import keep_likely, score_likely

    docs, labels = frame(spark)
    rows = score_likely(docs, labels).collect()
    by = {r["doc_id"]: r for r in rows}
    assert len(rows) == docs.count() and sum(r["doc_id"] == 103 for r in rows) == 2
    assert all(by[i]["kept"] for i in range(len(GOOD)) if i != 4) and not by[102]["kept"] and not by[104]["kept"]
    assert by[100]["kept"] and by[101]["kept"] and by[106]["surprise"] is None and by[106]["kept"] and by[200]["kept"] and by[200]["lang"] is None
    kept = keep_likely(docs, labels)
    assert kept.schema == docs.schema  # columns called surprise and kept are the input's own
    assert sorted(map(str, kept.collect())) == sorted(str(r) for r in docs.collect() if by[r["doc_id"]]["kept"])
    assert score_likely(docs.limit(0), labels).count() == 0
    assert keep_likely(docs, labels.limit(0)).count() == docs.count()


def test_labelled_documents(spark):
    from privmine.llm.lm_quality import op8_lm_quality

    sf = "/root/testdata/sf0.1"
    out = op8_lm_quality(spark, sf).join(spark.read.parquet(f"{sf}/labels.parquet"), "doc_id").groupBy("quality").agg(F.avg(F.col("kept").cast("double")).alias("kept")).collect()
    share = {r["quality"]: r["kept"] for r in out}
    assert share[1] >= 0.99 and share[0] <= 0.3


def plain_pairs(texts):
    """log p of a text's words, from dictionaries."""
    pairs = Counter(p for t in texts for s in [["<", *t.split(), ">"]] for p in zip(s, s[1:]))
    ends = Counter(b for _, b in pairs)
    n = {k: [sum(v == i for v in c.values()) for i in (1, 2, 3, 4)] for k, c in ((2, pairs), (1, ends))}

    def cut(k, v):
        y = n[k][0] / (n[k][0] + 2 * n[k][1]) if n[k][0] + 2 * n[k][1] else 0.5
        j = min(v, 3) - 1
        raw = j + 1 - (j + 2) * y * n[k][j + 1] / n[k][j] if n[k][j] else 0.5 * (j + 1)
        return min(max(raw, 0.05), j + 0.95)

    def p(a, b):
        total = sum(ends.values())
        low = (max(ends[b] - cut(1, ends[b]), 0) if ends[b] else 0) / total + sum(cut(1, v) for v in ends.values()) / total / (len(ends) + 1)
        after = [v for (x, _), v in pairs.items() if x == a]
        if not after:
            return low
        v = pairs[a, b]
        return ((max(v - cut(2, v), 0) if v else 0) + sum(cut(2, x) for x in after) * low) / sum(after)

    return lambda words: sum(math.log(p(a, b)) for s in [["<", *words, ">"]] for a, b in zip(s, s[1:]))


def plain_runs(texts):
    """log p of what each word is to the one before."""
    states = lambda t: "".join("=" if a == b and any(map(str.isalpha, a)) else "." for a, b in zip(t.split(), t.split()[1:]))
    grams = lambda t: [("\2\2\2" + states(t))[i : i + 4] for i in range(len(states(t)))]
    counts = {4: Counter(g for t in texts for g in grams(t))}
    for k in (3, 2, 1):
        counts[k] = Counter(g[1:] for g in counts[k + 1])

    def p(g):
        if not g:
            return 1 / (len(counts[1]) + 1)
        c = counts[len(g)]
        n = [sum(v == i for v in c.values()) for i in (1, 2, 3, 4)]
        y = n[0] / (n[0] + 2 * n[1]) if n[0] + 2 * n[1] else 0.5
        raw = [i + 1 - (i + 2) * y * n[i + 1] / n[i] if n[i] else 0.5 * (i + 1) for i in range(3)]
        cut = lambda v: min(max(raw[min(v, 3) - 1], 0.05), min(v, 3) - 0.05)
        own = [v for x, v in c.items() if x[:-1] == g[:-1]]
        return p(g[1:]) if not own else ((max(c[g] - cut(c[g]), 0) if c[g] else 0) + sum(map(cut, own)) * p(g[1:])) / sum(own)

    return lambda t: sum(math.log(p(g)) for g in grams(t))


def test_sums_match_plain_versions(spark):
    docs, labels = frame(spark)
    used = trained(docs, labels)
    chars, pairs, runs = plain_model(used), plain_pairs(used), plain_runs(used)
    for rows, hot in ((10**6, 10**6), (40, 3), (0, 0)):  # all n-grams in the workers' copy, some, none
        for r in sums(docs, labels, table_rows=rows, hot_pairs=hot):
            lang, text, words = r["lang"], r["text"], r["text"].split()
            if lang != "en":
                assert r["char"] is None and r["word"] is None and r["run"] is None
                continue
            for got, want in ((r["char"], chars(in_units(text))), (r["word"], pairs(words)), (r["run"], runs(text))):
                assert abs(got - want) <= 1e-9 * max(1, abs(want)), r
            assert (r["chars"], r["words"], r["runs"]) == (len(in_units(text)) + 1, len(words) + 1, max(len(words) - 1, 0))


def test_unknown_words_share_a_chance(spark):
    docs, labels = frame(spark)
    used = trained(docs, labels)
    words = Counter(w for t in used for w in t.split())
    # a vocabulary of four words: the others are one word, and share its chance evenly
    few = sorted(words, key=lambda w: (-words[w], w))[:4]
    known = lambda t: [w if w in few else "?" for w in t.split()]
    score = plain_pairs([" ".join(known(t)) for t in used])
    for r in sums(docs, labels, vocabulary=4):
        text = r["text"]
        if r["lang"] == "en":
            want = score(known(text)) - known(text).count("?") * math.log(len(words) - 4 + 1)
            assert abs(r["word"] - want) <= 1e-9 * abs(want), r


def test_counts_grow_with_the_text(spark):
    """What the model of words gathers has no bound but the text."""
    from privmine.llm import lm_words

    docs = spark.createDataFrame([("en", " ".join(f"w{(i * j) % 997}" for j in range(200))) for i in range(1, 81)], "lang string, text string")
    sizes = [sum(len(lm_words.unpack(bytes(r["keys"]))) for r in lm_words.count_shards(some, lm_words.vocabulary(some)[0], 4).where("kind = 0").collect()) for some in (docs.limit(20), docs)]
    assert sizes[1] > 3 * sizes[0]


def test_packed_numbers_come_back():
    import numpy as np

    from privmine.llm.lm_words import pack, pack_counts, unpack, unpack_counts

    keys = np.array([0, 1, 70_000, 2**32 - 1], np.uint32)
    assert unpack(pack(keys)).tolist() == keys.tolist() and unpack_counts(pack_counts(keys)).tolist() == keys.tolist()
    assert len(unpack(pack(keys[:0]))) == 0


def test_each_kind_of_bad_document(spark):
    from privmine.llm.lm_quality import op8_lm_quality

    sf = "/root/testdata/sf0.1"
    n = F.size(F.split("text", r"\s+"))
    kind = F.when(F.col("text").rlike(r"(?<!\S)(\S+)(?:\s+\1){3,}(?!\S)"), "repeat")
    for name, mark in (("pipe", r"\|"), ("symbol", r"[#$%&*]{3}"), ("shout", "!!")):
        kind = kind.when(F.size(F.split("text", mark)) > 0.2 * n, name)
    bad = spark.read.parquet(f"{sf}/labels.parquet").where("quality = 0").select("doc_id")
    docs = spark.read.parquet(f"{sf}/documents.parquet").join(bad, "doc_id", "left_semi").select("doc_id", kind.alias("kind"))
    share = {r["kind"]: r["kept"] for r in op8_lm_quality(spark, sf).join(docs, "doc_id").groupBy("kind").agg(F.avg(F.col("kept").cast("double")).alias("kept")).collect()}
    assert all(share[k] <= 0.05 for k in ("repeat", "pipe", "symbol", "shout")), share
