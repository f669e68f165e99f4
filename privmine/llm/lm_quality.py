"""Quality by perplexity under interpolated modified Kneser-Ney models of characters and words, per language.

Three models are trained on the trusted documents. ``CHARS``: 4-grams of UTF-16 code units. Pairs of words
(:mod:`privmine.llm.lm_words`): a closed vocabulary, so that a pair takes 32 bits; these counts grow with the
input. ``RUNS``: 4-grams of what each word is to the one before, the same or another, as runs of a repeated
word are no rarer in words or characters than other text. Lower orders count distinct left neighbours, and
every order has its own three discounts from its counts of counts.

Scoring joins the n-grams of documents with the counts. What is frequent is in a copy of bounded size that
every worker has (``TABLE_ROWS`` 4-grams, ``HOT_PAIRS`` pairs). A filter of ``FILTER_BYTES`` knows most of the
pairs that trusted text has not. All other n-grams travel packed to the shard of the counts that they belong
to, and what they add to a document comes back packed to the block of rows that they are from. Where a count
is found does not change a sum but for the order of additions.

A tenth of the trusted ids is kept out of the models. A document is rejected by a model if its mean surprise,
drawn towards that of its language while the document is short, exceeds a quantile of those held-out
documents by more than a margin; a language without any uses its trusted ones. A document stays if all three
models keep it.

Null texts count as empty. Empty texts have no surprise of their own, so they get the language's and stay.
A language without trusted documents has no model: surprise null, kept. A null language is one of its own.
Repeated rows are scored alike; extra columns, whatever their names, are kept as they are by
:func:`keep_likely`. An empty table gives none.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from privmine.llm import lm_words
from privmine.llm.common import slices, tidy
from privmine.llm.lm_words import by_language as places_by_language
from privmine.llm.lm_words import discount
from privmine.session import cut_lineage, prepare, table

ORDER = 4
#: 4-grams of characters that workers hold a copy of (16 bytes each), and pairs of words (12 bytes each).
TABLE_ROWS = 3_000_000
HOT_PAIRS = 1_000_000
FILTER_BYTES = 16_000_000
#: Trusted ids, and keys of rejected rows, up to which they are broadcast.
TRUSTED_ROWS = 4_000_000
#: Trusted text (bytes) for which there is one shard of counts, and pairs that a task gathers before it sends them.
SHARD_BYTES = 4_000_000
ASKED_PAIRS = 400_000
#: Rows of a block; a place in it takes 16 bits.
BLOCK_ROWS = 20_000
QUANTILE = 0.99
#: Units of typical text that every document is taken to have besides its own.
PRIOR_UNITS = 60
PRIOR_WORDS = 10
NO_LANGUAGE = "\0"


def units(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """All 4-grams of the padded texts, one for each unit and end, and how many each text has."""
    spelled = [("\x02" * (ORDER - 1) + t + "\x03").encode("utf-16-le", "surrogatepass") for t in texts]
    codes = np.frombuffer(b"".join(spelled), np.uint16).astype(np.uint64)
    sizes = np.array([len(s) // 2 for s in spelled], np.int64)
    grams = (codes[:-3] << np.uint64(48)) | (codes[1:-2] << np.uint64(32)) | (codes[2:-1] << np.uint64(16)) | codes[3:] if len(codes) > 3 else np.zeros(0, np.uint64)
    starts = np.cumsum(sizes) - sizes
    whole = np.ones(len(codes), bool)
    for k in range(1, ORDER):  # windows that reach over into the next text
        whole[starts + sizes - k] = False
    return grams[whole[: len(grams)]], sizes - (ORDER - 1)


@dataclass(frozen=True)
class Grams:
    """n-grams in one long: how many units, the bits of each, and what lists them."""

    order: int
    bits: int
    of: Callable[[list[str]], tuple[np.ndarray, np.ndarray]]

    def suffix(self, gram, order: int) -> Column:
        gram = F.col(gram) if isinstance(gram, str) else gram
        return gram if order == self.order else gram.bitwiseAND(F.lit((1 << (self.bits * order)) - 1))

    def context(self, gram: Column) -> Column:
        return F.shiftrightunsigned(gram, self.bits)


CHARS = Grams(ORDER, 16, units)


#: Units that are sorted at a time.
SLICE_UNITS = 1_000_000


def summed(grams: list[np.ndarray], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    keys, at = np.unique(np.concatenate(grams), return_inverse=True)
    return keys, np.bincount(at, np.concatenate(counts), len(keys)).astype(np.int64)


def counted(docs: DataFrame, kind: Grams = CHARS) -> DataFrame:
    """(lang, gram, n). A task sums up its own rows first."""

    def run(batches):
        held: dict[str, tuple[list, list]] = {}
        waiting: dict[str, list[str]] = {}
        size: dict[str, int] = {}

        def take(lang: str) -> None:
            grams, n = np.unique(kind.of(waiting.pop(lang))[0], return_counts=True)
            own = held.setdefault(lang, ([], []))
            own[0].append(grams)
            own[1].append(n)
            size[lang] = 0
            if sum(map(len, own[0])) > SLICE_UNITS:
                held[lang] = tuple([x] for x in summed(*own))

        for part in slices(batches):
            for lang, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                waiting.setdefault(lang, []).append(text or "")
                size[lang] = size.get(lang, 0) + len(text or "") + ORDER
                if size[lang] > SLICE_UNITS:
                    take(lang)
        for lang in list(waiting):
            take(lang)
        for lang, own in held.items():
            grams, n = summed(*own)
            for at in range(0, len(grams), 50_000):
                m = len(grams[at : at + 50_000])
                yield pa.RecordBatch.from_arrays([pa.array([lang] * m, pa.string()), pa.array(grams[at : at + 50_000].view(np.int64)), pa.array(n[at : at + 50_000])], names=["lang", "gram", "n"])

    rows = docs.select(language(), "text").mapInArrow(tidy(run), "lang string, gram long, n long")
    return rows.groupBy("lang", "gram").agg(F.sum("n").alias("n"))


def language() -> Column:
    return F.coalesce(F.col("lang"), F.lit(NO_LANGUAGE)).alias("lang")


def discounts(level: DataFrame) -> dict[str, tuple[float, float, float]]:
    """Per language: what is taken from counts of one, two, and more. Four sums a language reach the driver."""
    sums = level.groupBy("lang").agg(*[F.sum((F.col("n") == k).cast("long")).alias(f"n{k}") for k in (1, 2, 3, 4)]).collect()
    return {r["lang"]: discount([r["n1"], r["n2"], r["n3"], r["n4"]]) for r in sums}


def by_language(values: dict[str, tuple[float, ...]], k: int) -> Column:
    if not values:
        return F.lit(0.5)
    return F.element_at(F.create_map(*[F.lit(x) for lang, v in values.items() for x in (lang, float(v[k]))]), F.col("lang"))


class Model:
    """Counts and contexts of each order, as DataFrames."""

    def __init__(self, counts: DataFrame, kind: Grams = CHARS):
        self.kind = kind
        self.levels, self.contexts = {}, {}
        level = counts.withColumn("cut", F.lit(0.0))
        for order in range(kind.order, 0, -1):
            level = cut_lineage(level.select("lang", "gram", "n"))
            cuts = discounts(level)
            d1, d2, d3 = (by_language(cuts, k) for k in range(3))
            cut = F.when(F.col("n") == 1, d1).when(F.col("n") == 2, d2).otherwise(d3)
            self.levels[order] = level.select("lang", F.col("gram").alias(f"g{order}"), F.greatest(F.col("n") - cut, F.lit(0.0)).alias(f"c{order}"))
            self.contexts[order] = level.groupBy("lang", kind.context(F.col("gram")).alias(f"h{order}")).agg(F.sum("n").alias(f"t{order}"), (F.sum(cut) / F.sum("n")).alias(f"b{order}"), *([F.count(F.lit(1)).alias("kinds")] if order == 1 else []))
            if order > 1:
                level = level.groupBy("lang", kind.suffix("gram", order - 1).alias("gram")).agg(F.count(F.lit(1)).alias("n"))

    def log_probabilities(self, asked: DataFrame) -> DataFrame:
        """(lang, gram, logp) of the asked (lang, gram), for languages that the model has."""
        rows = asked.join(F.broadcast(self.contexts[1].drop("h1")), "lang")  # one row a language
        # a language has 65,536 units at most, so what stands for one unit is broadcast
        rows = rows.withColumn("g1", self.kind.suffix("gram", 1)).join(F.broadcast(self.levels[1]), ["lang", "g1"], "left")
        p = (F.coalesce(F.col("c1"), F.lit(0.0)) / F.col("t1")) + F.col("b1") / (F.col("kinds") + 1)
        rows = rows.withColumn("p", p).select("lang", "gram", "p")
        for order in range(2, self.kind.order + 1):
            rows = rows.withColumns({f"g{order}": self.kind.suffix("gram", order), f"h{order}": self.kind.context(self.kind.suffix("gram", order))})
            contexts = F.broadcast(self.contexts[2]) if order == 2 else self.contexts[order]
            rows = rows.join(contexts, ["lang", f"h{order}"], "left").join(self.levels[order], ["lang", f"g{order}"], "left")
            seen = F.coalesce(F.col(f"c{order}"), F.lit(0.0)) / F.col(f"t{order}") + F.col(f"b{order}") * F.col("p")
            rows = rows.withColumn("p", F.when(F.col(f"t{order}").isNull(), F.col("p")).otherwise(seen)).select("lang", "gram", "p")
        return rows.select("lang", "gram", F.log("p").alias("logp"))


class Lookup:
    """Values by n-gram, open addressing in numpy."""

    def __init__(self, grams: np.ndarray, values: np.ndarray):
        self.bits = max(4, int(np.ceil(np.log2(max(1, len(grams)) * 2))))
        self.keys, self.used = np.zeros(1 << self.bits, grams.dtype), np.zeros(1 << self.bits, bool)
        self.values = np.zeros(1 << self.bits, np.float64)
        slot, left = self.slot(grams), np.arange(len(grams))
        while len(left):
            own = slot[left]
            free = ~self.used[own]
            first = np.zeros(len(left), bool)
            first[np.unique(own, return_index=True)[1]] = True
            take = free & first
            at, who = own[take], left[take]
            self.keys[at], self.values[at], self.used[at] = grams[who], values[who], True
            left = left[~take]
            slot[left] = np.where(self.used[slot[left]] & (self.keys[slot[left]] != grams[left]), (slot[left] + 1) & ((1 << self.bits) - 1), slot[left])

    def slot(self, grams: np.ndarray) -> np.ndarray:
        wide = grams.view(np.uint64) if grams.dtype == np.int64 else grams.astype(np.uint64)
        return ((wide * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def get(self, grams: np.ndarray, absent: float = np.nan) -> np.ndarray:
        """The values, ``absent`` for what is not in the table."""
        slot = self.slot(grams)
        out = self.values[slot]
        wrong = np.flatnonzero((self.keys[slot] != grams) | ~self.used[slot])
        while len(wrong):
            gone = ~self.used[slot[wrong]]
            out[wrong[gone]] = absent
            wrong = wrong[~gone]
            slot[wrong] = (slot[wrong] + 1) & ((1 << self.bits) - 1)
            out[wrong] = self.values[slot[wrong]]
            wrong = wrong[(self.keys[slot[wrong]] != grams[wrong]) | ~self.used[slot[wrong]]]
        return out


class Characters:
    """A whole model of 4-grams of one language, small enough to be in every worker."""

    def __init__(self, grams: np.ndarray, counts: np.ndarray):
        """``grams`` of the highest order, ascending, as unsigned numbers, with their counts."""
        levels = []
        for order in range(ORDER, 0, -1):
            cuts = np.array(discount([(counts == k).sum() for k in (1, 2, 3, 4)]))
            taken = cuts[np.minimum(counts, 3) - 1]
            context, at = np.unique(grams >> np.uint64(16), return_inverse=True)
            total = np.bincount(at, counts)
            levels.append((order, grams, np.maximum(counts - taken, 0) / total[at], context, np.bincount(at, taken) / total))
            if order > 1:
                grams, counts = np.unique(grams & np.uint64((1 << (16 * (order - 1))) - 1), return_counts=True)
        self.chances, self.left = {}, {}
        for order, own, share, context, left in reversed(levels):
            if order == 1:
                self.least = left[0] / (len(own) + 1)  # of a unit that was never seen
                self.chances[1] = Lookup(own, share + self.least)
                continue
            self.left[order] = Lookup(context, left)
            lower = self.chance(own & np.uint64((1 << (16 * (order - 1))) - 1), order - 1)
            chances = share + left[np.searchsorted(context, own >> np.uint64(16))] * lower
            if order == ORDER:
                self.top = Lookup(own, np.log(chances))
            else:
                self.chances[order] = Lookup(own, chances)

    def chance(self, grams: np.ndarray, order: int) -> np.ndarray:
        out = self.chances[order].get(grams) if order < ORDER else np.full(len(grams), np.nan)
        new = np.flatnonzero(np.isnan(out))
        if order == 1:
            out[new] = self.least
        elif len(new):
            left = self.left[order].get(grams[new] >> np.uint64(16), 1.0)
            out[new] = left * self.chance(grams[new] & np.uint64((1 << (16 * (order - 1))) - 1), order - 1)
        return out

    def log_chances(self, grams: np.ndarray) -> np.ndarray:
        out = self.top.get(grams)
        new = np.flatnonzero(np.isnan(out))
        if len(new):
            distinct, at = np.unique(grams[new], return_inverse=True)
            out[new] = np.log(self.chance(distinct, ORDER))[at]
        return out


def trusted(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The documents that are labelled good."""
    good = labels.where("quality = 1 and doc_id is not null").select("doc_id").distinct()
    if good.limit(TRUSTED_ROWS + 1).count() <= TRUSTED_ROWS:
        good = F.broadcast(good)
    return docs.join(good, "doc_id", "left_semi")


def held_out() -> Column:
    """A tenth of the ids: the models don't know them, and limits are found on them."""
    return F.pmod(F.xxhash64("doc_id"), F.lit(10)) == 0


def row_keys() -> tuple[Column, Column]:
    """Two hashes of 64 bits that stand for a row's id, language and text."""
    return tuple(F.xxhash64(F.lit(k), F.col("doc_id").isNull(), "doc_id", F.col("lang").isNull(), "lang", F.coalesce("text", F.lit(""))) for k in (1, 2))


RESULT = "first long, second long, lang string, char double, chars long, word double, words long, run double, runs long"


#: Kinds of rows that meet in a shard, and then in a block: counts, pairs (later their gains), documents.
MODEL, ASKED, DOCUMENT = 0, 1, 2


def arrow_schema(ddl: str) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    return to_arrow_schema(StructType.fromDDL(ddl))


def completer(schema: str):
    """Rows of a block in, gains first: documents with all that their pairs add."""
    arrow = arrow_schema(schema)

    def run(batches):
        here, gains = None, np.zeros(1 << 16)
        for batch in batches:
            blocks, kinds = batch.column("block").to_numpy(), batch.column("kind").to_numpy()
            place = batch.column("place").fill_null(0).to_numpy()
            more = np.zeros(batch.num_rows)
            for begin in np.flatnonzero(np.concatenate([[True], blocks[1:] != blocks[:-1]])):
                end = begin + int(np.argmax(np.append(blocks[begin:] != blocks[begin], True)))
                if blocks[begin] != here:
                    here = blocks[begin]
                    gains[:] = 0
                for i in begin + np.flatnonzero(kinds[begin:end] == ASKED):
                    gains[lm_words.unpack(batch.column("docs")[i].as_py())] += np.frombuffer(batch.column("gains")[i].as_py(), np.float64)
                more[begin:end] = gains[place[begin:end]]
            words = batch.column("word").to_numpy(zero_copy_only=False) + more
            documents = pa.RecordBatch.from_arrays([pa.array(words, mask=np.isnan(words)) if f.name == "word" else batch.column(f.name).cast(f.type) for f in arrow], schema=arrow)
            yield documents.filter(pa.array(kinds == DOCUMENT))

    return run


class Likelihood:
    """Three models of the trusted text of ``docs``, and sums of log-probabilities of every row."""

    def __init__(self, docs: DataFrame, labels: DataFrame, table_rows: int = TABLE_ROWS, hot_pairs: int = HOT_PAIRS, vocabulary: int = lm_words.VOCABULARY):
        prepare(docs.sparkSession)
        self.docs = docs.select("doc_id", "lang", "text")
        if "Exchange" in docs._jdf.queryExecution().executedPlan().toString():
            self.docs = cut_lineage(self.docs)  # a task that runs again must see the same rows in the same order
        self.labels = labels
        known = trusted(self.docs, labels).where(~held_out())
        self.find_characters(known, table_rows)
        self.find_words(known.select(language(), "text"), hot_pairs, vocabulary)

    def find_characters(self, known: DataFrame, table_rows: int) -> None:
        counts = cut_lineage(counted(known))
        self.fits = counts.limit(table_rows + 1).count() <= table_rows
        self.model = None if self.fits else Model(counts)
        if self.fits:
            copy = counts.withColumn("value", F.col("n").cast("double"))
        else:  # the most frequent ones with what they come to, the others by a join
            copy = self.model.log_probabilities(counts.orderBy(F.desc("n"), "lang", "gram").limit(table_rows).select("lang", "gram")).withColumnRenamed("logp", "value")
        got = copy.select("lang", "gram", "value").toArrow()
        langs = np.array(got.column("lang").to_pylist(), object)
        grams, values = got.column("gram").to_numpy().view(np.uint64), got.column("value").to_numpy()
        order = np.argsort(grams)
        langs, grams, values = langs[order], grams[order], values[order]
        self.chars = {lang: (grams[langs == lang], values[langs == lang]) for lang in set(langs)}

    def find_words(self, known: DataFrame, hot_pairs: int, vocabulary: int) -> None:
        spark = known.sparkSession
        self.places, unknown = lm_words.vocabulary(known, vocabulary)
        size = known.agg(F.sum(F.octet_length("text"))).first()[0] or 0
        self.n_shards = max(int(spark.conf.get("spark.sql.shuffle.partitions")), size // SHARD_BYTES + 1)
        self.counts = cut_lineage(lm_words.count_shards(known, self.places, self.n_shards))
        self.languages = lm_words.languages(self.counts, lm_words.FIRST + len(self.places))
        self.unknown = float(np.log(unknown + 1))
        self.hot = {lang: (keys, self.languages[lang].seen(keys, n)) for lang, (keys, n) in lm_words.frequent(self.counts, hot_pairs).items()}
        self.bits = lm_words.filter_bits(self.counts, self.n_shards, FILTER_BYTES)
        rows = self.counts.where(F.col("kind") == lm_words.RUNS).select("lang", "keys", "counts").collect()  # one a language
        self.runs = {lang: lm_words.run_chances(lm_words.unpack(bytes(k)), lm_words.unpack_counts(bytes(n))) for lang, k, n in rows}

    def sums(self) -> DataFrame:
        """(doc_id, first, second, lang, ...): a row for each row of the documents."""
        docs = self.docs.select("doc_id", language(), F.coalesce("text", F.lit("")).alias("text"), *(k.alias(n) for k, n in zip(row_keys(), ("first", "second"))))
        rows = docs.select("lang", "text", "first", "second", "doc_id", F.pmod(F.xxhash64("doc_id", "first"), F.lit(self.n_shards)).cast("int").alias("shard"))
        own = f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, {RESULT}"
        sent = f"shard int, kind int, block long, place int, keys binary, docs binary, counts binary, {own}"
        asks = rows.mapInArrow(tidy(self.scorer(sent)), sent)
        model = self.counts.where(F.col("kind") == lm_words.PAIRS).select("shard", F.lit(MODEL).alias("kind"), "lang", "keys", "counts")
        dealt = asks.unionByName(model, allowMissingColumns=True).repartition(self.n_shards, "shard").sortWithinPartitions("shard", "kind")
        back = f"block long, kind int, place int, docs binary, gains binary, {own}"
        answers = dealt.mapInArrow(tidy(self.answerer(back)), back)
        home = answers.repartition(self.n_shards, "block").sortWithinPartitions("block", "kind")
        out = home.mapInArrow(tidy(completer(own)), own)
        if self.fits:
            return out
        rare = self.rare_characters(docs.dropDuplicates(["first", "second"])).withColumnRenamed("char", "rare")
        return out.join(rare, ["first", "second"], "left").withColumn("char", F.col("char") + F.coalesce("rare", F.lit(0.0))).drop("rare")

    def scorer(self, schema: str):
        """Rows of documents in; the same with what the copies know, and the pairs that are to be looked up."""
        arrow = arrow_schema(schema)
        chars, places, hot, languages, runs, unknown, bits, fits = self.chars, self.places, self.hot, self.languages, self.runs, self.unknown, self.bits, self.fits

        def frame(n: int, **columns) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([columns[f.name].cast(f.type) if f.name in columns else pa.nulls(n, f.type) for f in arrow], schema=arrow)

        def asks(block: int, waiting: list[tuple]):
            by_lang: dict[str, list] = {}
            for lang, *rest in waiting:
                by_lang.setdefault(lang, []).append(rest)
            rows = []
            for lang, own in by_lang.items():
                doc, keys = (np.concatenate(x) for x in zip(*own))
                shard = lm_words.shard_of(keys, len(bits))
                order = np.lexsort((keys, doc, shard))
                cuts = np.searchsorted(shard[order], np.arange(len(bits) + 1))
                for s in np.flatnonzero(np.diff(cuts)):
                    at = order[cuts[s] : cuts[s + 1]]
                    who, n = np.unique(doc[at], return_counts=True)
                    rows.append((s, lm_words.pack_counts(keys[at]), lm_words.pack(who), lm_words.pack_counts(n), lang))
            for at in range(0, len(rows), 64):
                part = {n: pa.array(list(c)) for n, c in zip(("shard", "keys", "docs", "counts", "lang"), zip(*rows[at : at + 64]))}
                n = len(part["shard"])
                yield frame(n, kind=pa.array([ASKED] * n), block=pa.array([block] * n), **part)

        def run(batches):
            import xxhash
            from pyspark import TaskContext

            whole = {lang: Characters(g, v.astype(np.int64)) for lang, (g, v) in chars.items()} if fits else {}
            some = {} if fits else {lang: Lookup(g, v) for lang, (g, v) in chars.items()}
            task, number = TaskContext.get().partitionId(), 0
            waiting, rows, held, size = [], [], 0, 0

            def out():
                names = b"".join(r["first"].to_numpy().tobytes() + r["second"].to_numpy().tobytes() for r in rows)
                block = xxhash.xxh3_64_intdigest(names + f"{task}/{number}".encode()) - (1 << 63)
                at = 0
                for r in rows:
                    n = len(r["first"])
                    yield frame(n, kind=pa.array([DOCUMENT] * n), block=pa.array([block] * n), place=pa.array(range(at, at + n)), **r)
                    at += n
                yield from asks(block, waiting)

            for part in slices(batches):
                langs, texts, n = part.column(0).to_pylist(), part.column(1).to_pylist(), part.num_rows
                sums, sizes = {k: np.full(n, np.nan) for k in ("char", "word", "run")}, {k: np.zeros(n, np.int64) for k in ("char", "word", "run")}
                for lang, at in places_by_language(langs):
                    own, at = [texts[i] for i in at], np.array(at)
                    if lang not in languages:
                        continue
                    grams, count = units(own)
                    values = whole[lang].log_chances(grams) if fits else some[lang].get(grams, 0.0) if lang in some else np.zeros(len(grams))
                    sums["char"][at], sizes["char"][at] = added(values, count), count
                    got = lm_words.read(own, places)
                    sizes["word"][at], sizes["run"][at] = got.n_pairs, got.n_runs
                    if lang in runs:
                        sums["run"][at] = added(runs[lang][got.runs], got.n_runs)
                    value, cold = chances(got.pairs, languages[lang], hot.get(lang), bits)
                    value = value - unknown * ((got.pairs & np.uint32(0xFFFF)) == lm_words.UNKNOWN)
                    sums["word"][at] = added(value, got.n_pairs)
                    if len(cold):
                        waiting.append((lang, size + np.repeat(at, got.n_pairs)[cold], got.pairs[cold]))
                        held += len(cold)
                rows.append({"shard": part.column(5), "lang": part.column(0), "first": part.column(2), "second": part.column(3), "doc_id": part.column(4)} | {k: pa.array(v, mask=np.isnan(v)) for k, v in sums.items()} | {f"{k}s": pa.array(v) for k, v in sizes.items()})
                size += n
                if held > ASKED_PAIRS or size > BLOCK_ROWS:
                    yield from out()
                    waiting, rows, held, size, number = [], [], 0, 0, number + 1
            if rows:
                yield from out()

        return run

    def answerer(self, schema: str):
        """Rows of a shard in, its counts first: what pairs gain by having been seen, summed by document."""
        languages, arrow = self.languages, arrow_schema(schema)

        def run(batches):
            here, known = None, {}
            for batch in batches:
                kinds, shards = batch.column("kind").to_numpy(), batch.column("shard").to_numpy()
                if (kinds == DOCUMENT).any():
                    own = batch.filter(pa.array(kinds == DOCUMENT))
                    yield pa.RecordBatch.from_arrays([own.column(f.name).cast(f.type) if f.name != "gains" else pa.nulls(own.num_rows, f.type) for f in arrow], schema=arrow)
                for i in np.flatnonzero(kinds != DOCUMENT):
                    if shards[i] != here:
                        here, known = shards[i], {}
                    lang, keys, counts = (batch.column(c)[i].as_py() for c in ("lang", "keys", "counts"))
                    if kinds[i] == MODEL:
                        known[lang] = lm_words.unpack(keys), lm_words.unpack_counts(counts)
                        continue
                    if lang not in known:
                        continue
                    pairs, own = lm_words.unpack_counts(keys).astype(np.uint32), languages[lang]
                    mine, n = known[lang]
                    at = np.minimum(np.searchsorted(mine, pairs), len(mine) - 1)
                    hit = np.flatnonzero(mine[at] == pairs)
                    gain = own.seen(pairs[hit], n[at[hit]]) - own.unseen(pairs[hit])
                    sizes = lm_words.unpack_counts(counts)
                    doc = np.repeat(np.arange(len(sizes)), sizes)[hit]
                    some = np.unique(doc)
                    if len(some):
                        row = {"block": batch.column("block")[i].as_py(), "kind": ASKED, "docs": lm_words.pack(lm_words.unpack(batch.column("docs")[i].as_py())[some]), "gains": np.bincount(doc, gain, len(sizes))[some].tobytes()}
                        yield pa.RecordBatch.from_arrays([pa.array([row.get(f.name)], f.type) for f in arrow], schema=arrow)

        return run

    def rare_characters(self, docs: DataFrame) -> DataFrame:
        """(first, second, char) of 4-grams that are not in the workers' copy, by a join."""
        copy = {lang: np.sort(g) for lang, (g, _) in self.chars.items()}

        def run(batches):
            for part in slices(batches):
                langs = part.column(0).to_pylist()
                grams, sizes = units(part.column(1).to_pylist())
                row = np.repeat(np.arange(part.num_rows), sizes)
                rare = np.ones(len(grams), bool)
                for lang, at in places_by_language(langs):
                    if lang in copy:
                        own = np.flatnonzero(np.isin(row, at))
                        rare[own] = ~np.isin(grams[own], copy[lang])
                row, grams = row[rare], grams[rare]
                order = np.lexsort((grams, row))
                row, grams = row[order], grams[order]
                new = np.flatnonzero(np.concatenate([[True], (row[1:] != row[:-1]) | (grams[1:] != grams[:-1])])) if len(row) else np.zeros(0, np.int64)
                who = pa.array(row[new])
                yield pa.RecordBatch.from_arrays([part.column(2).take(who), part.column(3).take(who), part.column(0).take(who), pa.array(grams[new].view(np.int64)), pa.array(np.diff(np.append(new, len(row))))], names=["first", "second", "lang", "gram", "n"])

        own = cut_lineage(docs.select("lang", "text", "first", "second").mapInArrow(tidy(run), "first long, second long, lang string, gram long, n long"))
        found = self.model.log_probabilities(own.select("lang", "gram").distinct())
        return own.join(found, ["lang", "gram"]).groupBy("first", "second").agg(F.sum(F.col("n") * F.col("logp")).alias("char"))


def added(values: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Sums of as many values as each size says; 0 for none."""
    return np.bincount(np.repeat(np.arange(len(sizes)), sizes), values, len(sizes))


def chances(pairs: np.ndarray, language: lm_words.Language, hot: tuple[np.ndarray, np.ndarray] | None, bits: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """log p of pairs as if those that the copy doesn't have were never seen, and which of them may have been."""
    out, cold = language.unseen(pairs), np.arange(len(pairs))
    if hot is not None:
        at = np.minimum(np.searchsorted(hot[0], pairs), len(hot[0]) - 1)
        known = hot[0][at] == pairs
        out[known] = hot[1][at[known]]
        cold = np.flatnonzero(~known)
    return out, cold[lm_words.perhaps_counted(pairs[cold], bits)]


#: Name, prior, whether the limit is one of drawn surprise (a few words are no measure of pairs or runs), margin.
#: Surprise by runs is mostly near 0, and a repeated word or two in a short text must not reach the limit.
MODELS = (("char", PRIOR_UNITS, False, 0.1), ("word", PRIOR_WORDS, True, 0.05), ("run", PRIOR_WORDS, True, 1.0))


def judged(model: Likelihood, quantile: float = QUANTILE) -> DataFrame:
    """A row for each row of the documents: doc_id, lang, key, and the verdicts."""
    scored = cut_lineage(model.sums())
    good = trusted(scored, model.labels).withColumn("held", held_out())

    def of(rows: list, name: str) -> Column:  # one row a language reached the driver
        pairs = [F.lit(x) for r in rows if r[name] is not None for x in (r["lang"], float(r[name]))]
        return F.try_element_at(F.create_map(*pairs), F.col("lang")) if pairs else F.lit(None).cast("double")

    usual = good.groupBy("lang").agg(*[(-F.sum(c) / F.sum(f"{c}s")).alias(c) for c, *_ in MODELS]).collect()
    drawn = {c: (-F.col(c) + prior * of(usual, c)) / (F.col(f"{c}s") + prior) for c, prior, *_ in MODELS}
    measure = {c: drawn[c] if by_drawn else -F.col(c) / F.col(f"{c}s") for c, _, by_drawn, _ in MODELS}
    at = lambda x: F.percentile_approx(x, quantile, 10_000)
    high = good.groupBy("lang").agg(*[F.coalesce(at(F.when(F.col("held"), measure[c])), at(measure[c])).alias(c) for c, *_ in MODELS]).collect()
    # a row without words or units has the language's surprise
    surprise = {c: F.when(F.col(c).isNull(), of(usual, c)).otherwise(drawn[c]) for c, *_ in MODELS}
    limit = {c: of(high, c) * (1 + margin) for c, _, _, margin in MODELS}
    keeps = [F.coalesce(surprise[c] <= limit[c], F.lit(True)) for c, *_ in MODELS]
    names = {"char": "", "word": "word_", "run": "run_"}
    shown = [x for c, *_ in MODELS for x in (surprise[c].alias(f"{names[c]}surprise"), limit[c].alias(f"{names[c]}limit"))]
    lang = F.when(F.col("lang") != NO_LANGUAGE, F.col("lang")).alias("lang")
    return scored.select("doc_id", lang, *shown, F.exp(surprise["char"]).alias("perplexity"), (keeps[0] & keeps[1] & keeps[2]).alias("kept"), "first", "second")


def score_likely(docs: DataFrame, labels: DataFrame, quantile: float = QUANTILE, **options) -> DataFrame:
    """doc_id and lang with ``surprise`` (mean -log p a unit), ``perplexity``, ``limit``, ``kept``, and surprise and limit of words and runs."""
    return judged(Likelihood(docs, labels, **options), quantile).drop("first", "second")


def keep_likely(docs: DataFrame, labels: DataFrame, quantile: float = QUANTILE, **options) -> DataFrame:
    """The rows of ``docs`` that stay, all columns as they were."""
    bad = cut_lineage(judged(Likelihood(docs, labels, **options), quantile).where("not kept").select("first", "second").distinct())
    marks = [f"_{n}_of_{len(docs.columns)}_{''.join(docs.columns)}" for n in ("first", "second")]  # no column's name is as long
    if bad.limit(TRUSTED_ROWS + 1).count() <= TRUSTED_ROWS:
        bad = F.broadcast(bad)
    return docs.withColumns(dict(zip(marks, row_keys()))).join(bad.toDF(*marks), marks, "left_anti").select(*docs.columns)


def op8_lm_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_likely(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
