"""Toxicity: embeddings of subwords, averaged, into a linear softmax, trained jointly in numpy.

A word is the bag of its hashed character n-grams (with word boundaries) and of itself; its vector is the
mean of theirs, so a misspelling that was never seen keeps most of the n-grams of what it misspells. A
window of ``WINDOW`` words is the mean of its words, and the softmax says how likely a window is toxic. A
document is as toxic as its most toxic window; in training, too, each document teaches through that
window (through all of its words in the first rounds, while no window stands out).

Because the softmax is linear, each n-gram adds a fixed amount to a window's log-odds. Workers get those
amounts, one float for each of ``N_BUCKETS`` hash buckets: a table of fixed size.

Learned from at most ``MAX_POSITIVE`` and ``MAX_NEGATIVE`` labelled rows, those with the smallest hash of
doc_id; held-out rows (crc32 of doc_id modulo 5 is 0) are never among them. Null and empty texts, and texts
without words, get the score of the intercept alone. Rows without an id are scored, too. Without labels of
both classes the score is the share of positives. Ties and repeated rows get equal scores.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from privmine.llm.common import slices, tidy
from privmine.session import prepare, table

N_BUCKETS = 1 << 17
DIMENSION = 8
NGRAMS = (3, 4, 5)
WINDOW = 1
EPOCHS = 200
WARM = 30
#: Share of each word's subwords that take part in a round of training.
KEPT = 0.5
MAX_POSITIVE = 2000
MAX_NEGATIVE = 4000
#: Words whose amount a worker keeps; beyond it the cache starts anew.
CACHE_WORDS = 250_000
EDGE = "\"'.,;:!?()[]{}<>|*#$%&-_~`"


def words_of(text: str) -> list[str]:
    return text.lower().split()


def subwords(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(word number, bucket) of every n-gram of every word, hashed all at once."""
    spelled = "".join(f"\n<{w.strip(EDGE) or w}>" for w in words) + "\n"
    codes = np.frombuffer(spelled.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
    ends = codes == 10
    number = np.cumsum(ends) - 1
    prime = np.uint64(0x9E3779B97F4A7C15)
    owners, hashes = [], []
    rolling, inside = np.zeros(len(codes), np.uint64), np.ones(len(codes), bool)
    for n in range(1, max(NGRAMS) + 1):
        rolling = rolling[: len(codes) - n + 1] * prime + codes[n - 1 :] + np.uint64(1)
        inside = inside[: len(codes) - n + 1] & ~ends[n - 1 :]
        if n in NGRAMS:
            owners.append(number[: len(rolling)][inside])
            hashes.append(rolling[inside] ^ np.uint64(n))
    marks = np.flatnonzero(ends)
    # a word as a whole: its characters weighted by powers of an odd number of their place in the word
    offset = np.arange(len(codes) - 1) - np.repeat(marks[:-1], np.diff(marks))
    powers = np.cumprod(np.concatenate([[np.uint64(1)], np.full(int(offset.max(initial=0)), prime)]))
    whole = np.add.reduceat(codes[:-1] * powers[offset], marks[:-1]) if len(words) else np.zeros(0, np.uint64)
    owners.append(np.arange(len(words)))
    hashes.append(whole ^ np.uint64(7))
    mixed = np.concatenate(hashes) * np.uint64(0xD6E8FEB86659FD93)
    mixed ^= mixed >> np.uint64(32)
    mixed *= np.uint64(0xD6E8FEB86659FD93)
    return np.concatenate(owners), (mixed >> np.uint64(47)).astype(np.int64) % N_BUCKETS


def top_windows(amounts: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each document the first word and the mean of its highest window; documents have one word at least."""
    total = np.concatenate([[0.0], np.cumsum(amounts)])
    at = np.arange(len(amounts))
    last = np.repeat(starts + sizes, sizes)
    span = np.minimum(WINDOW, np.repeat(sizes, sizes))
    fits = at + span <= last
    means = np.where(fits, (total[np.minimum(at + span, len(amounts))] - total[at]) / span, -np.inf)
    best = np.maximum.reduceat(means, starts)
    first = np.flatnonzero(means == np.repeat(best, sizes))
    doc = np.repeat(np.arange(len(starts)), sizes)[first]
    return first[np.unique(doc, return_index=True)[1]], best


def train(texts: list[str], labels: list[int], seed: int = 0) -> tuple[np.ndarray, float]:
    """Amount of each bucket, and the intercept."""
    vocabulary: dict[str, int] = {}
    docs, y, seen = [], [], set()
    for text, label in zip(texts, labels):
        if text in seen:
            continue
        seen.add(text)
        own = np.array([vocabulary.setdefault(w, len(vocabulary)) for w in words_of(text)], np.int64)
        if len(own):
            docs.append(own)
            y.append(label)
    y = np.array(y, float)
    share = (y.sum() + 0.5) / (len(y) + 1.0)
    if not len(y) or y.min() == y.max():
        return np.zeros(N_BUCKETS), float(np.log(share / (1 - share)))
    word, bucket = subwords(list(vocabulary))
    sizes = np.array([len(d) for d in docs])
    starts, flat = np.concatenate([[0], np.cumsum(sizes)[:-1]]), np.concatenate(docs)
    doc_of = np.repeat(np.arange(len(docs)), sizes)
    rng = np.random.default_rng(seed)
    embedding = rng.normal(0, 0.3, (N_BUCKETS, DIMENSION))
    output = rng.normal(0, 0.3, (2, DIMENSION))
    bias = np.zeros(2)
    squares = [np.full_like(embedding, 1e-8), np.full_like(output, 1e-8), np.full_like(bias, 1e-8)]
    weight = np.where(y > 0, 0.5 / max(y.mean(), 1e-9), 0.5 / max(1 - y.mean(), 1e-9))
    for epoch in range(EPOCHS):
        direction = output[1] - output[0]
        # a part of each bag is left out in turn, so that no n-gram, nor the word itself, carries a word alone
        held = (rng.random(len(word)) < KEPT).astype(float)
        bag = np.maximum(np.bincount(word, held, len(vocabulary)), 1.0)
        amounts = np.bincount(word, held * (embedding @ direction)[bucket], len(vocabulary)) / bag
        if epoch < WARM:
            logit = np.bincount(doc_of, amounts[flat], len(docs)) / sizes
            chosen, owner, width = flat, doc_of, sizes
        else:
            first, logit = top_windows(amounts[flat], starts, sizes)
            width = np.minimum(WINDOW, sizes)
            owner = np.repeat(np.arange(len(docs)), width)
            chosen = flat[np.repeat(first, width) + np.arange(len(owner)) - np.repeat(np.cumsum(width) - width, width)]
        p = 1 / (1 + np.exp(-np.clip(logit + bias[1] - bias[0], -30, 30)))
        slope = weight * (p - y) / len(y)
        by_word = np.bincount(chosen, (slope / width)[owner], len(vocabulary)) / bag
        by_bucket = np.bincount(bucket, held * by_word[word], N_BUCKETS)
        # the two outputs get opposite gradients, and every bucket a multiple of their difference
        pull = by_bucket @ embedding
        gradients = [np.outer(by_bucket, direction) + 1e-7 * embedding, np.stack([-pull, pull]) + 1e-6 * output, np.array([-slope.sum(), slope.sum()])]
        for value, gradient, square, rate in zip((embedding, output, bias), gradients, squares, (0.1, 0.05, 0.05)):
            square += gradient**2
            value -= rate * gradient / np.sqrt(square)
    return embedding @ (output[1] - output[0]), float(bias[1] - bias[0])


class Scorer:
    """A model in a worker, with the amounts of words that it has met."""

    def __init__(self, amounts: np.ndarray, bias: float):
        self.amounts, self.bias, self.known = amounts, bias, {}

    def scores(self, texts: list[str | None]) -> np.ndarray:
        split = [words_of(t or "") for t in texts]
        if len(self.known) > CACHE_WORDS:
            self.known.clear()
        known = self.known
        fresh = list({w for x in split for w in x if w not in known})
        for at in range(0, len(fresh), 50_000):
            part = fresh[at : at + 50_000]
            word, bucket = subwords(part)
            known.update(zip(part, (np.bincount(word, self.amounts[bucket], len(part)) / np.bincount(word, minlength=len(part))).tolist()))
        sizes = np.array([len(x) for x in split], np.int64)
        logit = np.full(len(split), self.bias)
        if sizes.sum():
            own = np.flatnonzero(sizes)
            flat = np.fromiter((known[w] for x in split for w in x), float, int(sizes.sum()))
            logit[own] += top_windows(flat, np.concatenate([[0], np.cumsum(sizes[own])[:-1]]), sizes[own])[1]
        return 1 / (1 + np.exp(-np.clip(logit, -30, 30)))


def is_held_out(doc_id: str = "doc_id"):
    """Rows without an id are in no fold: nothing is learned from them."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 5 == 0, F.lit(False))


def training_rows(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """Texts with labels: a bounded number of rows, so the side that is broadcast is bounded, too."""
    known = labels.where(~is_held_out() & F.col("toxic").isNotNull()).select("doc_id", "toxic")
    some = lambda label, n: known.where(F.col("toxic") == label).orderBy(F.xxhash64("doc_id"), "doc_id").limit(n)
    return docs.select("doc_id", "text").join(F.broadcast(some(1, MAX_POSITIVE).unionByName(some(0, MAX_NEGATIVE))), "doc_id")


def fit(docs: DataFrame, labels: DataFrame) -> tuple[np.ndarray, float]:
    rows = training_rows(docs, labels).toArrow().sort_by("doc_id")
    return train([t or "" for t in rows.column("text").to_pylist()], rows.column("toxic").to_pylist())


def score_texts(docs: DataFrame, model: tuple[np.ndarray, float], id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id and score of each row."""
    prepare(docs.sparkSession)
    amounts, bias = model[0].astype(np.float32), model[1]
    kind = docs.schema[id_col].dataType.simpleString()
    schema = f"`{id_col}` {kind}, score double"

    def run(batches):
        scorer = Scorer(amounts.astype(float), bias)
        for part in slices(batches):
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(scorer.scores(part.column(1).to_pylist()))], names=[id_col, "score"])

    return docs.select(id_col, text_col).mapInArrow(tidy(run), schema)


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    scored = score_texts(docs, fit(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", is_held_out().alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
