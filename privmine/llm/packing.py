"""Best-fit packing of tokenised documents into sequences of a fixed length.

Lengths are whole numbers up to the capacity, so the whole instance is its histogram: at most ``capacity``
counts, whatever the number of documents. The driver solves the histogram. First the dominance reduction
after Martello and Toth fixes sets that no other choice for their largest document can beat: a document
with which nothing else fits, one that another fills exactly, one whose largest partner is at least as long
as any two documents that would fit in its stead, and one with the two that fill it best, if the longer of
them is its largest partner and the shorter cannot be exchanged for a longer one; the last two only where no
three others fit. What is left is packed best-fit, longest first.
The result is a list of runs (length, ranks, sequence numbers, place), to which each document is led by
its rank among the documents of its length. Ranks are dealt in hash buckets, so that a length which a
third of all rows share is ranked by many tasks.

Null and empty texts consist of the closing id alone. Rows with a null id are packed too. Ties go to the
smaller id and piece; rows that repeat an id are ordered by their checksum. An empty table gives no rows.
"""

from __future__ import annotations

import heapq
import re
import zlib
from array import array
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from privmine.llm.common import CACHES, slices, tidy
from privmine.session import cut_lineage, prepare, table

CAPACITY = 2048
#: Hash buckets in which the documents of one length are ranked.
BUCKETS = 256
#: Text chunks kept by a worker; beyond it the cache starts anew.
CACHE_CHUNKS = 500_000
#: Python's str.split() takes these as white space, the tokenizer doesn't.
ODD = ("\x1c", "\x1d", "\x1e", "\x1f")
#: Letters that composition leaves alone and that lower case maps one to one.
PLAIN = re.compile("([A-Za-z\xc0-\xd6\xd8-\xf6\xf8-\xff]+)([.,]?)")


class Known(dict):
    """Ids of chunks, made when first asked for.

    A chunk of plain letters, with a full stop or comma behind it or not, is one word to the tokenizer (and
    the stop another); it goes straight to the merges, its letters spelled in the tokenizer's byte alphabet.
    Every other chunk goes through the whole tokenizer.
    """

    def __init__(self, tokenizer):
        super().__init__()
        CACHES.append(self)
        self.tokenizer, self.merges = tokenizer, tokenizer.model.tokenize
        letters = [chr(c) for c in range(256) if PLAIN.fullmatch(chr(c))]
        self.spelled = {ord(c): tokenizer.pre_tokenizer.pre_tokenize_str(tokenizer.normalizer.normalize_str(c))[0][0] for c in letters}
        self.stops = {stop: self.whole(stop) for stop in ("", ".", ",")}

    def whole(self, text: str) -> bytes:
        return array("I", self.tokenizer.encode(text, add_special_tokens=False).ids).tobytes()

    def __missing__(self, chunk: str) -> bytes:
        if (plain := PLAIN.fullmatch(chunk)) is None:
            ids = self.whole(chunk)
        else:
            word, stop = plain.groups()
            ids = array("I", [t.id for t in self.merges(word.translate(self.spelled))]).tobytes() + self.stops[stop]
        self[chunk] = ids
        return ids


class Chunks:
    """Ids of a text by its chunks between white space.

    The tokenizer's normaliser and split never look across white space, so a text's ids are those of its
    chunks in turn; equal chunks are encoded once. Texts with characters on which the two notions of white
    space differ are encoded whole.
    """

    made: dict[str, Chunks] = {}

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.known = Known(Tokenizer.from_file(path))

    @classmethod
    def of(cls, path: str) -> Chunks:
        if path not in cls.made:
            cls.made[path] = cls(path)
        return cls.made[path]

    def encode(self, text: str) -> bytes:
        if len(self.known) > CACHE_CHUNKS:
            self.known.clear()
        if any(c in text for c in ODD):
            return self.known.whole(text)
        return b"".join(map(self.known.__getitem__, text.split()))


def tokenise(docs: DataFrame, path: str, capacity: int = CAPACITY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per piece: id, piece, start, length and crc32 of the ids; a document's last id is 0."""
    import os

    prepare(docs.sparkSession)
    kind = docs.schema[id_col].dataType.simpleString()
    schema = f"`{id_col}` {kind}, piece int, start long, length long, ids_crc32 long"
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    arrow = to_arrow_schema(StructType.fromDDL(schema))

    def run(batches):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        chunks = Chunks.of(path)
        for part in slices(batches):
            out: list[tuple] = []
            for key, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                flat = chunks.encode(text or "") + b"\0\0\0\0"
                n = len(flat) // 4
                for piece, start in enumerate(range(0, n, capacity)):
                    own = flat[4 * start : 4 * (start + capacity)]
                    out.append((key, piece, start, len(own) // 4, zlib.crc32(own)))
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in out], f.type) for k, f in enumerate(arrow)], schema=arrow)

    return docs.select(id_col, text_col).mapInArrow(tidy(run), schema)


def solve(histogram: dict[int, int], capacity: int = CAPACITY) -> list[tuple[tuple[int, ...], int]]:
    """Patterns (lengths in a sequence) with their multiplicities."""
    counts = np.zeros(capacity + 1, np.int64)
    for length, n in histogram.items():
        counts[length] = n
    out: list[tuple[tuple[int, ...], int]] = []
    if counts[capacity]:
        out.append(((capacity,), int(counts[capacity])))
        counts[capacity] = 0
    rest = reduce_dominated(counts, capacity, out)
    best_fit(rest, capacity, out)
    return out


def reduce_dominated(counts: np.ndarray, capacity: int, out: list) -> np.ndarray:
    """Fix dominating sets, largest length first, and return the counts that no rule settles.

    Lengths that were put aside count as alternatives, too.
    """
    counts, left = counts.copy(), np.zeros_like(counts)

    def best_pair(every: np.ndarray, room: int) -> tuple[int, int]:
        """The two present lengths that fit with the largest sum, the longer one first; of equal sums that with the longest."""
        there, best = np.flatnonzero(every[: room + 1]), (0, 0)
        at = np.searchsorted(there, room - there, side="right") - 1
        for a, k in zip(there, at):
            b = int(there[k]) if k >= 0 else 0
            if b == a and every[a] < 2:
                b = int(there[k - 1]) if k > 0 else 0
            if b and (int(a) + b, max(int(a), b)) > (sum(best), best[0]):
                best = max(int(a), b), min(int(a), b)
        return best

    def longer_two(every: np.ndarray, pair: tuple[int, int], room: int) -> bool:
        """Whether two documents that stand just before the pair's shorter one in order of length fit, other than the pair's longer."""
        above = np.flatnonzero(every[pair[1] + 1 :])[:2] + pair[1] + 1
        next_two = np.repeat(above, np.minimum(every[above], 2))[:2]
        between = int(every[pair[1] + 1 : pair[0] + 1].sum())  # the longer one of the pair is the last of these
        return pair[0] > pair[1] and between > 2 and len(next_two) == 2 and int(next_two.sum()) <= room

    for length in range(capacity, 0, -1):
        while counts[length]:
            room, every = capacity - length, counts + left
            every[length] -= 1  # one is the document in question, the others are possible partners
            fits = np.flatnonzero(every[: room + 1])
            if not len(fits):
                fixed, times = (length,), int(counts[length])
            else:
                partner = int(fits[-1])
                smallest = np.repeat(fits[:3], np.minimum(every[fits[:3]], 3))[:3]
                three = len(smallest) == 3 and smallest.sum() <= room
                free = int(counts[partner]) - (partner == length)
                pair = (0, 0) if partner == room or three else best_pair(every, room)
                fixed = ()
                if free >= 1 and (partner == room or not three and partner >= sum(pair)):
                    fixed = (length, partner)
                elif not three and sum(pair) > partner and pair[0] == partner and not longer_two(every, pair, room):
                    fixed = (length, *pair)
                need = {x: fixed.count(x) for x in fixed}
                times = min((int(counts[x]) // n for x, n in need.items()), default=0)
                if not times:
                    left[length] += counts[length]
                    counts[length] = 0
                    break
            for x in fixed:
                counts[x] -= times
            out.append((fixed, times))
    return left


def best_fit(counts: np.ndarray, capacity: int, out: list) -> None:
    """Longest first, each into the fullest open sequence that has room; equal cases are handled together."""
    open_by_room: dict[int, list[list]] = defaultdict(list)  # room: [pattern, how many]
    rooms: list[int] = []

    def put(room: int, pattern: tuple[int, ...], times: int) -> None:
        if room == 0:
            out.append((pattern, times))
            return
        if room not in open_by_room or not open_by_room[room]:
            heapq.heappush(rooms, room)
        open_by_room[room].append([pattern, times])

    for length in map(int, np.flatnonzero(counts)[::-1]):
        n = int(counts[length])
        while n:
            fits = sorted(r for r in set(rooms) if r >= length and open_by_room[r])
            if not fits:
                each = capacity // length
                full, more = divmod(n, each)
                if full:
                    put(capacity - each * length, (length,) * each, full)
                if more:
                    put(capacity - more * length, (length,) * more, more and 1)
                break
            room = fits[0]
            pattern, times = open_by_room[room].pop()
            use = min(n, times)
            if use < times:
                open_by_room[room].append([pattern, times - use])
            put(room - length, (*pattern, length), use)
            n -= use
        rooms[:] = [r for r in set(rooms) if open_by_room[r]]
        heapq.heapify(rooms)
    for held in open_by_room.values():
        out.extend((pattern, times) for pattern, times in held)


def runs(patterns: list[tuple[tuple[int, ...], int]]) -> dict[int, np.ndarray]:
    """For each length rows (first rank, first sequence, place); a run's n-th document goes to its n-th sequence."""
    made: dict[int, list[tuple[int, int, int]]] = defaultdict(list)
    used: dict[int, int] = defaultdict(int)
    sequence = 0
    for pattern, times in patterns:
        place = 0
        for length in pattern:
            made[length].append((used[length], sequence, place))
            used[length] += times
            place += length
        sequence += times
    return {k: np.array(v, np.int64) for k, v in made.items()}


def pack(pieces: DataFrame, capacity: int = CAPACITY, id_col: str = "doc_id") -> DataFrame:
    """``pieces`` needs ``piece``, ``length`` and ``ids_crc32``; adds ``sequence_id`` and ``offset``."""
    pieces = cut_lineage(pieces.withColumn("_bucket", F.pmod(F.xxhash64(id_col, "piece"), F.lit(BUCKETS)).cast("int")))
    sizes = pieces.groupBy("length", "_bucket").agg(F.count(F.lit(1)).alias("_n"))
    # at most capacity x BUCKETS rows, whatever the input
    before = sizes.select("length", "_bucket", (F.sum("_n").over(Window.partitionBy("length").orderBy("_bucket")) - F.col("_n")).alias("_before"))
    histogram = {r["length"]: r["n"] for r in sizes.groupBy("length").agg(F.sum("_n").alias("n")).collect()}
    placed = runs(solve(histogram, capacity))
    ranked = pieces.join(before, ["length", "_bucket"]).withColumn("_rank", F.col("_before") + F.row_number().over(Window.partitionBy("length", "_bucket").orderBy(id_col, "piece", "ids_crc32")) - 1)
    names = [c for c in pieces.columns if c != "_bucket"]
    from pyspark.sql.pandas.types import to_arrow_schema

    schema = ranked.select(*names).withColumns({"sequence_id": F.lit(0).cast("long"), "offset": F.lit(0).cast("long")}).schema
    arrow, n = to_arrow_schema(schema), len(names)

    def run(batches):
        for part in batches:
            length, rank = part.column(names.index("length")).to_numpy(), part.column(n).to_numpy()
            sequence, offset = np.zeros(len(length), np.int64), np.zeros(len(length), np.int64)
            for x in np.unique(length):
                at, own = np.flatnonzero(length == x), placed[int(x)]
                k = np.searchsorted(own[:, 0], rank[at], side="right") - 1
                sequence[at], offset[at] = own[k, 1] + rank[at] - own[k, 0], own[k, 2]
            yield pa.RecordBatch.from_arrays([c.cast(f.type) for c, f in zip([*part.columns[:n], pa.array(sequence), pa.array(offset)], arrow)], schema=arrow)

    return ranked.select(*names, "_rank").mapInArrow(tidy(run), schema)


def pack_documents(docs: DataFrame, path: str, capacity: int = CAPACITY) -> DataFrame:
    return pack(tokenise(docs, path, capacity), capacity)


def op9_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from privmine import _tokenizer_assets

    return pack_documents(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))
