"""Words of a text as numbers of a closed vocabulary, and packed counts of their neighbours.

The vocabulary holds the ``VOCABULARY`` words that trusted text has most often, so a pair of neighbours fits
32 bits. All other words are one unknown word, whose chance is shared evenly by as many words as the
vocabulary left out. Counts of pairs grow with the text and stay in shards by hash of the pair; every shard
is packed into few rows, sorted and compressed, so that a pair travels in about three bytes.
"""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import chain, islice, repeat
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from privmine.llm.common import slices, tidy
from privmine.session import written

#: Words that are told apart; 16 bits a word leave room for 65,533.
VOCABULARY = 65_000
UNKNOWN, START, END, FIRST = 0, 1, 2, 3
#: Pairs that a task holds before it packs them.
HELD_PAIRS = 1_000_000
#: What a word is to the one before: another one, the same, or there is none before.
ANOTHER, SAME, NONE = 0, 1, 2
RUN_WIDTH = 4


@dataclass
class Read:
    """Texts as numbers: pairs with START and END (words + 1 a text), and run states (words - 1 a text)."""

    pairs: np.ndarray
    n_pairs: np.ndarray
    runs: np.ndarray
    n_runs: np.ndarray


def read(texts: list[str], places: dict[str, int]) -> Read:
    split = [t.split() for t in texts]
    sizes = np.fromiter(map(len, split), np.int64, len(split))
    flat = list(chain.from_iterable(split))
    ends = np.cumsum(sizes + 2)
    inner = np.ones(int(ends[-1]) if len(ends) else 0, bool)
    inner[ends - 1] = inner[ends - sizes - 2] = False
    row = np.full(len(inner), END, np.uint32)
    row[ends - sizes - 2] = START
    row[inner] = np.fromiter(map(places.get, flat, repeat(UNKNOWN)), np.uint32, len(flat))
    whole = np.ones(len(row), bool)
    whole[ends - 1] = False  # pairs that reach over into the next text
    pairs = ((row[:-1] << np.uint32(16)) | row[1:])[whole[:-1]] if len(row) else row
    at = np.arange(len(flat)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
    state = np.zeros(len(flat), np.int64)
    state[1:] = np.fromiter(map(eq, flat, islice(flat, 1, None)), bool, max(len(flat) - 1, 0))
    for k in np.flatnonzero(state):  # marks and numbers in a row are no repeated word
        state[k] = any(map(str.isalpha, flat[k]))
    state[at == 0] = NONE
    runs = state.copy()
    for back in range(1, RUN_WIDTH):
        before = np.full(len(flat), NONE)
        before[back:] = state[: max(len(flat) - back, 0)]
        before[at <= back] = NONE
        runs += before * 3**back
    return Read(pairs, sizes + 1, runs[at > 0], np.maximum(sizes - 1, 0))


def vocabulary(texts: DataFrame, size: int = VOCABULARY) -> tuple[dict[str, int], int]:
    """The ``size`` most frequent words with their numbers, and how many words are left out."""

    def run(batches):
        counts: Counter = Counter()

        def out():
            yield pa.RecordBatch.from_arrays([pa.array(counts.keys(), pa.string()), pa.array(counts.values(), pa.int64())], names=["word", "n"])
            counts.clear()

        for part in slices(batches):
            for text in part.column(0).to_pylist():
                counts.update((text or "").split())
            if len(counts) > HELD_PAIRS // 2:
                yield from out()
        yield from out()

    rows = texts.select("text").mapInArrow(tidy(run), "word string, n long").groupBy("word").agg(F.sum("n").alias("n"))
    with written(rows) as counted:
        best = counted.orderBy(F.desc("n"), "word").limit(size).toArrow().column("word").to_pylist()
        total = counted.count()
    return {word: FIRST + k for k, word in enumerate(best)}, total - len(best)


def shard_of(keys: np.ndarray, n_shards: int) -> np.ndarray:
    return ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(33)).astype(np.int64) % n_shards


def pack(keys: np.ndarray) -> bytes:
    """Ascending 32-bit numbers as compressed differences, byte by byte of their weight."""
    gaps = np.diff(keys.astype(np.uint32), prepend=np.uint32(0))
    return zlib.compress(gaps.view(np.uint8).reshape(-1, 4).T.tobytes(), 1)


def unpack(data: bytes) -> np.ndarray:
    raw = np.frombuffer(zlib.decompress(data), np.uint8)
    return np.cumsum(np.ascontiguousarray(raw.reshape(4, -1).T).view(np.uint32).ravel(), dtype=np.uint32)


def pack_counts(counts: np.ndarray) -> bytes:
    return zlib.compress(counts.astype(np.uint32).view(np.uint8).reshape(-1, 4).T.tobytes(), 1)


def unpack_counts(data: bytes) -> np.ndarray:
    raw = np.frombuffer(zlib.decompress(data), np.uint8)
    return np.ascontiguousarray(raw.reshape(4, -1).T).view(np.uint32).ravel().astype(np.int64)


def summed(keys: list[np.ndarray], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    every, at = np.unique(np.concatenate(keys), return_inverse=True)
    return every, np.bincount(at, np.concatenate(counts), len(every)).astype(np.int64)


#: Kind of packed counts: pairs of words, or run states (which have one shard for each language).
PAIRS, RUNS = 0, 1
PACKED = "shard int, kind int, lang string, keys binary, counts binary"


def rows_of(rows: list[tuple]) -> pa.RecordBatch:
    shard, kind, lang, keys, counts = zip(*rows)
    columns = [pa.array(shard, pa.int32()), pa.array(kind, pa.int32()), pa.array(lang, pa.string()), pa.array(keys, pa.binary()), pa.array(counts, pa.binary())]
    return pa.RecordBatch.from_arrays(columns, names=["shard", "kind", "lang", "keys", "counts"])


def by_language(langs: list[str]) -> Iterator[tuple[str, list[int]]]:
    places: dict[str, list[int]] = {}
    for k, lang in enumerate(langs):
        places.setdefault(lang, []).append(k)
    yield from places.items()


def count_shards(texts: DataFrame, places: dict[str, int], n_shards: int) -> DataFrame:
    """Packed counts of (lang, text), one row for each kind, language and shard."""

    def tasks(batches):
        held: dict[tuple[int, str], tuple[list, list]] = {}

        def put(kind, lang, keys):
            own = held.setdefault((kind, lang), ([], []))
            for x, y in zip(own, np.unique(keys, return_counts=True)):
                x.append(y)

        def out():
            for (kind, lang), own in held.items():
                keys, counts = summed(*own)
                shard = shard_of(keys, n_shards) if kind == PAIRS else np.zeros(len(keys), np.int64)
                order = np.argsort(shard, kind="stable")
                cuts = np.searchsorted(shard[order], np.arange(n_shards + 1))
                rows = [(s, kind, lang, pack(keys[order[i:j]]), pack_counts(counts[order[i:j]])) for s, (i, j) in enumerate(zip(cuts, cuts[1:])) if i < j]
                if rows:
                    yield rows_of(rows)
            held.clear()

        size = 0
        for part in slices(batches):
            langs, own = part.column(0).to_pylist(), part.column(1).to_pylist()
            for lang, at in by_language(langs):
                got = read([own[i] or "" for i in at], places)
                put(PAIRS, lang, got.pairs)
                put(RUNS, lang, got.runs)
                size += len(got.pairs)
            if size > HELD_PAIRS:
                yield from out()
                size = 0
        yield from out()

    def merge(batches):
        key, keys, counts = None, [], []
        for batch in batches:
            for shard, kind, lang, k, n in zip(*(c.to_pylist() for c in batch.columns)):
                if (shard, kind, lang) != key:
                    if key:
                        every, total = summed(keys, counts)
                        yield rows_of([(*key, pack(every), pack_counts(total))])
                    key, keys, counts = (shard, kind, lang), [], []
                keys.append(unpack(k))
                counts.append(unpack_counts(n))
        if key:
            every, total = summed(keys, counts)
            yield rows_of([(*key, pack(every), pack_counts(total))])

    packed = texts.select("lang", "text").mapInArrow(tidy(tasks), PACKED)
    return packed.repartition(n_shards, "shard").sortWithinPartitions("shard", "kind", "lang").mapInArrow(tidy(merge), PACKED)


def discount(counts_of_counts) -> tuple[float, float, float]:
    """What is taken from counts of one, two, and more, from how many counts are one to four."""
    n = [int(x) for x in counts_of_counts]
    y = n[0] / (n[0] + 2 * n[1]) if n[0] + 2 * n[1] else 0.5
    raw = [k + 1 - (k + 2) * y * n[k + 1] / n[k] if n[k] else 0.5 * (k + 1) for k in range(3)]
    return tuple(min(max(d, 0.05), k + 0.95) for k, d in enumerate(raw))


def run_chances(codes: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """log p of every code of run states, from how often each occurs; a language has at most 81 codes."""
    level = {tuple(int(c) // 3**k % 3 for k in range(RUN_WIDTH - 1, -1, -1)): int(n) for c, n in zip(codes, counts)}
    orders = []
    for _ in range(RUN_WIDTH):
        cuts = discount([sum(n == k for n in level.values()) for k in (1, 2, 3, 4)])
        total, left, own = Counter(), Counter(), {}
        for gram, n in level.items():
            cut = cuts[min(n, 3) - 1]
            own[gram] = max(n - cut, 0)
            total[gram[:-1]] += n
            left[gram[:-1]] += cut
        orders.append((own, total, left))
        level = Counter(gram[1:] for gram in level)

    def chance(gram: tuple[int, ...]) -> float:
        if not gram:
            return 1 / (len(orders[-1][0]) + 1)
        own, total, left = orders[RUN_WIDTH - len(gram)]
        lower, context = chance(gram[1:]), gram[:-1]
        return (own.get(gram, 0) + left[context] * lower) / total[context] if total[context] else lower

    return np.log([chance(tuple(c // 3**k % 3 for k in range(RUN_WIDTH - 1, -1, -1))) for c in range(3**RUN_WIDTH)])


@dataclass
class Language:
    """Chances of words by number: of each as the next one of an unknown context, and what each context leaves to them."""

    total: np.ndarray  # pairs that begin with the word
    left: np.ndarray  # share that discounts take there; 1 where nothing was seen
    lower: np.ndarray
    cuts: tuple[float, float, float]

    def seen(self, pairs: np.ndarray, counts: np.ndarray) -> np.ndarray:
        """log p of pairs that trusted text has so many times."""
        a, b = pairs >> np.uint32(16), pairs & np.uint32(0xFFFF)
        return np.log(np.maximum(counts - np.array(self.cuts)[np.minimum(counts, 3) - 1], 0) / self.total[a] + self.left[a] * self.lower[b])

    def unseen(self, pairs: np.ndarray) -> np.ndarray:
        return np.log(self.left[pairs >> np.uint32(16)] * self.lower[pairs & np.uint32(0xFFFF)])


STATS = "lang string, word int, total long, one long, two long, more long, kinds long"


def languages(counts: DataFrame, n_words: int) -> dict[str, Language]:
    """At most one row for each word of the vocabulary and language reaches the driver."""

    def run(batches):
        for batch in batches:
            for lang, k, n in zip(*(batch.column(c).to_pylist() for c in (2, 3, 4))):
                keys, counts = unpack(k), unpack_counts(n)
                a, b, top = keys >> np.uint32(16), keys & np.uint32(0xFFFF), np.minimum(counts, 3)
                sums = [np.bincount(a, counts, n_words), *(np.bincount(a[top == x], minlength=n_words) for x in (1, 2, 3)), np.bincount(b, minlength=n_words)]
                table = np.stack(sums, 1).astype(np.int64)
                some = np.flatnonzero(table.any(1))
                yield pa.RecordBatch.from_arrays([pa.array([lang] * len(some), pa.string()), pa.array(some, pa.int32()), *(pa.array(c) for c in table[some].T)], names=[f.split()[0] for f in STATS.split(", ")])
                # a row of its own says how many pairs occur once, twice, ...
                few = [int((counts == x).sum()) for x in (1, 2, 3, 4)]
                yield pa.RecordBatch.from_arrays([pa.array([lang], pa.string()), pa.array([-1], pa.int32()), *(pa.array([x], pa.int64()) for x in (*few, 0))], names=[f.split()[0] for f in STATS.split(", ")])

    sums = counts.where(F.col("kind") == PAIRS).mapInArrow(tidy(run), STATS).groupBy("lang", "word").agg(*[F.sum(c).alias(c) for c in ("total", "one", "two", "more", "kinds")])
    got = sums.toArrow()
    lang, word = np.array(got.column("lang").to_pylist(), object), got.column("word").to_numpy()
    values = np.stack([got.column(c).to_numpy() for c in ("total", "one", "two", "more", "kinds")], 1) if got.num_rows else np.zeros((0, 5))
    out = {}
    for name in sorted(set(lang)):
        own = lang == name
        cuts = discount(values[own & (word < 0)][0][:4])
        table = np.zeros((n_words, 5))
        table[word[own & (word >= 0)]] = values[own & (word >= 0)]
        total, kinds = table[:, 0], table[:, 4]
        left = np.where(total > 0, (table[:, 1:4] @ np.array(cuts)) / np.maximum(total, 1), 1.0)
        low = np.array(discount([(kinds == x).sum() for x in (1, 2, 3, 4)]))
        taken = np.where(kinds > 0, low[np.clip(kinds.astype(int), 1, 3) - 1], 0)
        lower = np.maximum(kinds - taken, 0) / kinds.sum() + taken.sum() / kinds.sum() / ((kinds > 0).sum() + 1)
        out[name] = Language(np.maximum(total, 1), left, lower, cuts)
    return out


def filter_bits(counts: DataFrame, n_shards: int, size: int) -> np.ndarray:
    """Two bits for each counted pair, of ``size`` bytes in all: most pairs that no trusted text has miss one of them.

    A shard has a part of the bits to itself.
    """
    own = max(size // n_shards, 8)

    def run(batches):
        here, bits = None, None
        for batch in batches:
            for shard, k in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                if shard != here:
                    if here is not None:
                        yield pa.RecordBatch.from_arrays([pa.array([here], pa.int32()), pa.array([np.packbits(bits, bitorder="little").tobytes()], pa.binary())], names=["shard", "bits"])
                    here, bits = shard, np.zeros(8 * own, bool)
                for place in bit_places(unpack(k), 8 * own):
                    bits[place] = True
        if here is not None:
            yield pa.RecordBatch.from_arrays([pa.array([here], pa.int32()), pa.array([np.packbits(bits, bitorder="little").tobytes()], pa.binary())], names=["shard", "bits"])

    # a language's row of a shard adds its bits to those of the others
    rows = counts.where(F.col("kind") == PAIRS).select("shard", "keys").mapInArrow(tidy(run), "shard int, bits binary").collect()
    out = np.zeros((n_shards, own), np.uint8)
    for shard, bits in rows:
        out[shard] |= np.frombuffer(bytes(bits), np.uint8)
    return out


def bit_places(pairs: np.ndarray, n_bits: int) -> tuple[np.ndarray, np.ndarray]:
    wide = pairs.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)
    wide ^= wide >> np.uint64(32)
    wide *= np.uint64(0xD6E8FEB86659FD93)
    return ((wide >> np.uint64(34)) % np.uint64(n_bits)).astype(np.int64), ((wide & np.uint64(0x3FFFFFFF)) % np.uint64(n_bits)).astype(np.int64)


def perhaps_counted(pairs: np.ndarray, bits: np.ndarray) -> np.ndarray:
    shard = shard_of(pairs, len(bits))
    out = np.ones(len(pairs), bool)
    for place in bit_places(pairs, 8 * bits.shape[1]):
        out &= (bits[shard, place >> 3] >> (place & 7).astype(np.uint8) & 1).astype(bool)
    return out


def frequent(counts: DataFrame, most: int) -> dict[str, tuple[np.ndarray, np.ndarray]]:
    """Pairs and counts, by language, of the largest counts that ``most`` pairs at most have."""

    def ladder(batches):
        for batch in batches:
            for n in batch.column(4).to_pylist():
                value, times = np.unique(unpack_counts(n), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(value), pa.array(times)], names=["count", "times"])

    pairs = counts.where(F.col("kind") == PAIRS)
    # few counts are large, so this has about as many rows as the square root of the largest
    steps = pairs.mapInArrow(tidy(ladder), "count long, times long").groupBy("count").agg(F.sum("times").alias("times")).orderBy(F.desc("count")).limit(most).toArrow()
    above = np.cumsum(steps.column("times").to_numpy()) if steps.num_rows else np.zeros(0)
    inside = int((above <= most).sum())
    if not inside:
        return {}
    least = int(steps.column("count").to_numpy()[inside - 1])

    def chosen(batches):
        for batch in batches:
            for lang, k, n in zip(*(batch.column(c).to_pylist() for c in (2, 3, 4))):
                keys, times = unpack(k), unpack_counts(n)
                if (some := times >= least).any():
                    yield rows_of([(0, PAIRS, lang, pack(keys[some]), pack_counts(times[some]))])

    found: dict[str, list] = {}
    for lang, k, n in pairs.mapInArrow(tidy(chosen), PACKED).select("lang", "keys", "counts").collect():
        found.setdefault(lang, []).append((unpack(bytes(k)), unpack_counts(bytes(n))))
    out = {}
    for lang, own in found.items():
        keys, times = (np.concatenate(x) for x in zip(*own))
        order = np.argsort(keys)
        out[lang] = keys[order], times[order]
    return out
