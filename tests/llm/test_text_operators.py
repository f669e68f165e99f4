"""Operators on single texts against the libraries or plain brute force."""

import base64
import hashlib
import re
import zlib
from collections import Counter

import numpy as np
from privmine import _tokenizer_assets as P
import pytest

TEXTS = [
    None, "", " ", "\n\n", "one", "Don't  stop\t\tit's  2024 é ñandú 漢字 🙂 é \x1c x\x1dy",
    "Licensed under CC BY-NC 4.0. Released under the MIT License.\nUnder the mit license under the MIT license",
    "SPDX-License-Identifier: (MIT OR Apache-2.0) AND GPL-2.0 WITH Classpath-exception-2.0\nbody",
    "Apache License, Version 2.0", "a b c d e f a b c d e\na b c d e f a b c d e", "home | menu\n" + "word " * 40,
    "x" * 5000 + " " + "ab cd " * 700, "the same line here\n" * 6 + "and one more", "É" * 30 + " ΣΑΣ ͅ",
]
EMPTY = "doc_id long, text string, source string, kept string"


def frame(spark, texts=TEXTS):
    return spark.createDataFrame([(i, t, "s", "clash") for i, t in enumerate(texts)] + [(0, texts[0], None, None)], EMPTY)


def rows(df):
    return sorted((r.asDict() for r in df.collect()), key=lambda r: (r["doc_id"], str(r)))


def brute_rules(text):
    text = text or ""
    words = re.findall(r"[^\x20\x09-\x0D]+", text)
    windows = Counter(tuple(words[i : i + 5]) for i in range(len(words) - 4))
    covered = {j for i in range(len(words) - 4) if windows[tuple(words[i : i + 5])] > 1 for j in range(i, i + 5)}
    lines = [x for x in text.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), len(lines) - len(set(lines)), len(covered)


def test_quality_rules(spark):
    from privmine.llm.quality_rules import score_lines

    for r in rows(score_lines(frame(spark), with_text=True)):
        n, chars, symbols, copies, repeats = brute_rules(TEXTS[r["doc_id"]])
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == (n, chars, symbols, copies, repeats)
        assert r["base_failed"] == (n < 10 or 100 * repeats > 20 * n)
        assert not (r["base_failed"] and r["kept"])
    assert score_lines(spark.createDataFrame([], EMPTY)).count() == 0


def test_quality_rules_large_vocabulary():
    from privmine.llm.quality_rules import repeated_words

    rng = np.random.default_rng(0)
    words = [str(x) for x in rng.integers(0, 20_000, 9000)]
    words += words[100:160]
    assert repeated_words(words) == brute_rules(" ".join(words))[4]


def test_clean_documents_stay(spark):
    from privmine.llm.quality_rules import keep_good

    df = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").join(spark.read.parquet("/root/testdata/sf0.01/labels.parquet"), "doc_id")
    kept = {r["doc_id"] for r in keep_good(df).select("doc_id").collect()}
    good = [r["doc_id"] for r in df.filter("quality = 1").collect()]
    long_enough = [r["doc_id"] for r in df.filter("quality = 1 and size(split(text, ' ')) >= 12").collect()]
    assert len(kept & set(good)) >= 0.95 * len(long_enough)
    assert keep_good(df).columns == df.columns


def test_byte_bpe_matches_library(spark):
    import tiktoken

    from privmine.llm.byte_bpe import digest_texts, encode_texts, read_ranks

    path = P.path("byte_bpe_multi_50k.tiktoken")
    library = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=read_ranks(path), special_tokens={})
    for r in rows(digest_texts(frame(spark), path, P.PATTERN)):
        text = TEXTS[r["doc_id"]] or ""
        ids = library.encode_ordinary(text)
        assert r["n_tokens"] == len(ids)
        assert r["ids_sha256"] == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert r["decoded_sha256"] == hashlib.sha256(text.encode()).hexdigest()
    real = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    for r, t in zip(rows(encode_texts(real, path, P.PATTERN)), sorted(real.collect(), key=lambda r: r["doc_id"])):
        assert r["ids"] == library.encode_ordinary(t["text"]) and bytes(r["decoded"]) == t["text"].encode()
    assert digest_texts(spark.createDataFrame([], EMPTY), path, P.PATTERN).count() == 0


def test_byte_bpe_fold_column(spark):
    from privmine.llm.byte_bpe import fold, fold_column, read_ranks
    from pyspark.sql import functions as F

    ranks = read_ranks(P.path("byte_bpe_multi_50k.tiktoken"))
    words = ["", " the", "thonblean", " ñandú", "漢字", "aaaaaaa", " worthless", "🙂🙂", "mississippi", "abababab"]
    got = spark.createDataFrame([(w,) for w in words], "w string").select("w", fold_column(F.col("w"), ranks).alias("ids")).collect()
    assert {r["w"]: r["ids"] for r in got} == {w: fold(w.encode(), ranks) if w else [] for w in words}


def brute_licenses(text):
    text = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")
    words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", text)
    phrases = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}
    hits = sorted((i, label) for p, label in phrases.items() for i in range(len(words)) if words[i : i + len(p.split())] == p.split())
    return len(words), len(hits), hits[0][0] if hits else None, hits[-1][0] if hits else None, ",".join(sorted({x for _, x in hits}))


def test_license_scan(spark):
    from privmine.llm.licenses import scan_licenses

    for r in rows(scan_licenses(frame(spark))):
        assert (r["n_words"], r["n_base"], r["first_word"], r["last_word"], r["base_labels"]) == brute_licenses(TEXTS[r["doc_id"]])
        assert set(filter(None, r["base_labels"].split(","))) <= set(filter(None, r["labels"].split(",")))
    tagged = next(r for r in rows(scan_licenses(frame(spark))) if r["doc_id"] == 7)
    assert tagged["labels"] == "apache-2,gpl-2,mit"
    real = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    want = {r["doc_id"]: brute_licenses(r["text"]) for r in real.collect()}
    for r in rows(scan_licenses(real)):
        assert (r["n_words"], r["n_base"], r["first_word"], r["last_word"], r["base_labels"]) == want[r["doc_id"]]


def test_license_expressions():
    from privmine.llm.licenses import evaluate, to_postfix

    assert to_postfix("MIT OR Apache-2.0 AND GPL-2.0 WITH X") == ["mit", "apache-2.0", "gpl-2.0", "x", "with", "and", "or"]
    assert evaluate("(MIT OR GPL-3.0) AND BSD-3-Clause") == ({"mit", "gpl-3", "bsd"}, 1.0)
    assert evaluate("MIT OR (GPL-3.0 AND AGPL-3.0)")[1] == 1.0
    for broken in ("", "AND MIT", "(MIT", "MIT)", "MIT OR", "MIT (OR) GPL-2.0"):
        with pytest.raises(ValueError):
            evaluate(broken)


def test_packing(spark):
    from tokenizers import Tokenizer

    from privmine.llm.packing import pack_documents

    library, path = Tokenizer.from_file(P.path("word_bpe_49k.json")), P.path("word_bpe_49k.json")
    texts = TEXTS[1:] + ["<|endoftext|> plain<|startoftext|>x", "İstanbul ǅ"]
    found = rows(pack_documents(spark.createDataFrame([(i, t, "s", "c") for i, t in enumerate(texts)] + [(99, None, None, None)], EMPTY), path))
    want = {}
    for i, t in [*enumerate(texts), (99, "")]:
        ids = library.encode(t, add_special_tokens=False).ids + [0]
        for piece, at in enumerate(range(0, len(ids), 2048)):
            want[i, piece] = (at, len(ids[at : at + 2048]), zlib.crc32(np.array(ids[at : at + 2048], "<u4").tobytes()))
    assert {(r["doc_id"], r["piece"]): (r["start"], r["length"], r["ids_crc32"]) for r in found} == want
    gapless(found, 2048)
    assert pack_documents(spark.createDataFrame([], EMPTY), path).count() == 0


def gapless(found, capacity):
    by = {}
    for r in found:
        by.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for x in by.values():
        at = 0
        for offset, length in sorted(x):
            assert offset == at
            at += length
        assert at <= capacity
    return len(by)


@pytest.mark.parametrize("seed", range(12))
def test_packing_solver(seed):
    from privmine.llm.packing import solve

    rng = np.random.default_rng(seed)
    capacity = int(rng.integers(5, 60))
    histogram = Counter(int(x) for x in rng.integers(1, capacity + 1, int(rng.integers(1, 200))) if seed % 2 or x > capacity // 5)
    patterns = solve(histogram, capacity)
    placed = Counter()
    for pattern, times in patterns:
        assert sum(pattern) <= capacity and times > 0
        for x in pattern:
            placed[x] += times
    assert placed == histogram
    bins, total = sum(t for _, t in patterns), sum(k * n for k, n in histogram.items())
    assert bins <= max(-(-total // capacity), 1) * 1.25 + sum(n for k, n in histogram.items() if 2 * k > capacity)


def test_packing_close_to_bound(spark):
    from privmine.llm.packing import pack_documents

    found = rows(pack_documents(spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), P.path("word_bpe_49k.json")))
    total = sum(r["length"] for r in found)
    assert gapless(found, 2048) <= -(-total // 2048) * 1.01 + 1
