"""Secret scans: fixed patterns, and two character Markov models compared by their log-likelihood ratio.

One model is trained on random strings, the other on ordinary identifiers. Both labelled samples are fixed:
``N_RANDOM`` digests in four spellings, and identifiers made by rule from the words in ``PARTS``; a table of
labelled strings of one's own may be given instead. Every token of 16 characters or more is scored. It is a
secret if its mean log-likelihood ratio a character, random over ordinary, passes a threshold, which is
higher for tokens of letters alone, as prose has long words of other languages than the sample's.

Everything is SQL functions: counts by ``groupBy``, scores by a fold over a literal table of 67 x 67 ratios.
Time is linear in the text but for running sums, which take a logarithm more.

Null and empty texts have no spans: counts 0, the digest of the empty string. Spans of a kind are leftmost
and do not overlap; ties in start go by the order of kinds. A token that touches a base span is no Markov
span, base spans always stay. Repeated rows get equal results; extra columns are ignored by the query.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from privmine.llm.common import text_or_empty
from privmine.llm.spans import blanked, spans
from privmine.session import table

#: The base patterns. Only the keywords ignore case, and only that of ASCII letters.
ASSIGN = r"""(?:(?i)(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ASSIGN_NEEDS = r"(?i)pass|secret|token|api_?key"
ACCESS = r"AKIA[A-Z0-9]{14,}"  # a run is taken whole, so 18 characters or more of it fail or pass together
HEX = r"[0-9a-f]{16,}"
KINDS = ("assign", "access", "hex", "markov")

#: Written over base spans before tokens are looked for: a code point that no text may hold as a character.
FILLER = "\ufdd0"
TOKEN = rf"(?<![A-Za-z0-9+/_={FILLER}-])[A-Za-z0-9+/_-]{{16,}}+={{0,2}}(?![{FILLER}])"
ALPHABET = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789+/_-"
SIZE = len(ALPHABET) + 1  # position 0 is the start, and any other character
N_RANDOM = 3000
THRESHOLD = 0.55
#: For tokens without a digit, or without a letter.
STRICT = 1.1
#: Words that identifiers are made of.
PARTS = (
    "account add alert amount app archive asset auth base best body branch buffer button cache card catalog check class click clock cluster collection column comment config container context copy "
    "create customer database debug delete depth dict discount document download edge element employee encode engine error export feature file find flag font frame gateway graph handler header "
    "helper host import info input instance item job key language layer length library line list local log logger manager master max memory message method min model monitor network note object "
    "option output package parameter parser path payment pixel player point port price print product project provider public queue range reader region release render request resource result "
    "review root row run scale schema script section send server session settings sheet size socket space split stage state step store string summary switch sync table target team test theme time "
    "total train transfer trigger unit upload util value vector video visible worker zone"
)


def samples(spark: SparkSession) -> DataFrame:
    """Labelled strings: (word, random)."""
    digest = F.sha2(F.col("id").cast("string"), 256)
    kinds = F.array(digest, F.base64(F.unhex(digest)), F.substring(F.base64(F.unhex(F.sha2(digest, 512))), 1, 40), F.upper(F.regexp_replace(F.base64(F.unhex(digest)), "[+/=a-m]", "")))
    drawn = spark.range(N_RANDOM).select(F.explode(kinds).alias("word"), F.lit(True).alias("random"))
    parts = PARTS.split()
    part = lambda k: F.element_at(F.lit(parts), (F.pmod(F.xxhash64(F.col("id"), F.lit(k)), F.lit(len(parts))) + 1).cast("int"))
    made = spark.range(N_RANDOM).select("id", F.concat_ws("_", part(1), part(2), F.when(F.col("id") % 2 == 0, part(3))).alias("name"))
    camel = F.regexp_replace(F.initcap(F.regexp_replace("name", "_", " ")), " ", "")
    number = F.lpad((F.col("id") % 100).cast("string"), 2, "0")
    path = F.regexp_replace("name", "_", "/")
    spelled = F.array("name", camel, F.upper("name"), F.regexp_replace("name", "_", "-"), path, F.concat("name", F.lit("_v"), number), F.concat(camel, F.lit("20"), number), F.concat(F.lit("test_"), F.col("name"), F.lit("_"), number), F.concat(F.lit("get"), camel, F.lit("ById")), F.concat(F.lit("build-20"), number, F.lit("-01-15-"), F.col("name")))
    return drawn.unionByName(made.select(F.explode(spelled).alias("word"), F.lit(False).alias("random")))


def ratios(labelled: DataFrame) -> list[float]:
    """log P(next | char) under random strings minus that under ordinary ones, row by row of the table."""
    code = lambda at: F.expr(f"locate(substr(word, {at}, 1), '{ALPHABET}')")
    pairs = labelled.where("length(word) > 0").select("random", "word", F.explode(F.sequence(F.lit(1), F.length("word"))).alias("at"))
    counted = pairs.select("random", F.when(F.col("at") > 1, code("at - 1")).otherwise(0).alias("a"), code("at").alias("b")).groupBy("random", "a", "b").count().collect()
    sums = {True: [[0.5] * SIZE for _ in range(SIZE)], False: [[0.5] * SIZE for _ in range(SIZE)]}
    for r in counted:
        sums[r["random"]][r["a"]][r["b"]] += r["count"]
    log = {k: [[math.log(x / sum(row)) for x in row] for row in rows] for k, rows in sums.items()}
    return [log[True][a][b] - log[False][a][b] for a in range(SIZE) for b in range(SIZE)]


def mean_ratio(word: Column, table_of_ratios: list[float]) -> Column:
    """Mean log-likelihood ratio a character."""
    literal = F.expr(f"cast(split('{','.join(f'{x:.5f}' for x in table_of_ratios)}', ',') as array<double>)")
    codes = F.transform(F.split(word, ""), lambda c: F.call_function("locate", c, F.lit(ALPHABET)))
    start = F.struct(F.lit(0).alias("before"), F.lit(0.0).alias("sum"))
    step = lambda acc, c: F.struct(c.alias("before"), (acc["sum"] + F.element_at(literal, acc["before"] * SIZE + c + 1)).alias("sum"))
    return F.when(F.char_length(word) > 0, F.aggregate(codes, start, step, lambda acc: acc["sum"]) / F.char_length(word)).otherwise(F.lit(0.0))


def find_secrets(docs: DataFrame, text_col: str = "text", threshold: float = THRESHOLD, strict: float = STRICT, model: list[float] | None = None, labelled: DataFrame | None = None) -> DataFrame:
    """Adds ``secrets``: array of (start, kind, end), kind as position in ``KINDS``, sorted.

    ``labelled`` (word, random) trains the models in place of the fixed samples.
    """
    if model is None:
        model = ratios(samples(docs.sparkSession) if labelled is None else labelled)
    text = text_or_empty(text_col)
    kind = "array<struct<start:int,kind:int,end:int>>"

    def numbered(found: Column, k: int) -> Column:
        return F.transform(found, lambda s: F.struct(s["start"].alias("start"), F.lit(k).alias("kind"), s["end"].alias("end")))

    long = lambda w: F.char_length(w) >= 12
    assign = F.filter(spans(text, ASSIGN, ASSIGN_NEEDS, 2), lambda s: long(s["word"]))
    marked = docs.withColumns({"_secrets_base": F.concat(numbered(assign, 0), numbered(spans(text, ACCESS, "AKIA"), 1), numbered(spans(text, HEX), 2)), "_secrets_rest": text})
    short = F.transform(F.regexp_extract_all("_secrets_rest", F.lit(ASSIGN), F.lit(2)), lambda w: ~long(w))
    for pattern, keep in ((ASSIGN, short), (ACCESS, None), (HEX, None)):
        marked = marked.withColumn("_secrets_rest", F.when(F.size("_secrets_base") > 0, blanked(F.col("_secrets_rest"), pattern, keep, FILLER)).otherwise(F.col("_secrets_rest")))
    marked = marked.withColumn("_secrets_token", spans(F.col("_secrets_rest"), TOKEN))
    mixed = lambda w: w.rlike("[0-9]") & w.rlike("[A-Za-z]")
    drawn = F.filter("_secrets_token", lambda s: mean_ratio(s["word"], model) > F.when(mixed(s["word"]), threshold).otherwise(strict))
    return marked.withColumn("secrets", F.array_sort(F.concat("_secrets_base", numbered(drawn, 3))).cast(kind)).drop("_secrets_base", "_secrets_token", "_secrets_rest")


def joined(found: Column) -> Column:
    names = F.array(*map(F.lit, KINDS))
    return F.array_join(F.transform(found, lambda s: F.concat_ws(":", F.element_at(names, s["kind"] + 1), s["start"].cast("string"), s["end"].cast("string"))), ",")


def op10_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find_secrets(table(spark, sf_dir, "documents").select("doc_id", "text"))
    of = lambda k: F.size(F.filter("secrets", lambda s: s["kind"] == k)).cast("long")
    return found.select(
        "doc_id",
        of(0).alias("n_assign"),
        of(1).alias("n_access"),
        of(2).alias("n_hex"),
        F.sha2(joined(F.filter("secrets", lambda s: s["kind"] < 3)), 256).alias("base_sha256"),
        joined(F.col("secrets")).alias("spans"),
        of(3).alias("n_markov"),
    )
