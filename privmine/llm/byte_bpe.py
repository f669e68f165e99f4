"""Byte-level BPE: ranked merges over the byte pieces of distinct words, and decoding.

A text is split by the pattern of the vocabulary; equal words are encoded once. The merge fold joins, as
long as any neighbouring pair has a rank, the leftmost pair of the lowest rank. Two forms exist:

* :func:`encode_texts`, Arrow batches; distinct words are folded once per worker and kept in a bounded
  cache. The query uses this form.
* :func:`fold_column`, Spark's higher-order functions over an array of byte pieces with a literal rank
  map, for columns of words. A literal map is searched entry by entry, so each lookup costs as many
  comparisons as a bucket of the map has entries; README has its measured speed.

Null texts count as empty. An empty text has no ids, and the digest of the empty string. Invalid
surrogates cannot occur in Spark strings. Repeated rows get equal results.
"""

from __future__ import annotations

import base64
import hashlib
import heapq

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from privmine.llm.common import CACHES, map_columns
from privmine.session import prepare, table

#: Words kept by a worker; beyond it the cache starts anew.
CACHE_WORDS = 400_000


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as lines:
        return {base64.b64decode(piece): int(rank) for piece, rank in map(bytes.split, lines)}


#: Bytes from which on a word is folded with a heap of its pairs: a scan for the lowest rank takes quadratic time.
LONG = 200


def fold(word: bytes, ranks: dict[bytes, int]) -> list[int]:
    """Ids of one word."""
    whole = ranks.get(word)
    if whole is not None:
        return [whole]
    if len(word) >= LONG:
        return fold_long(word, ranks)
    pieces = [word[i : i + 1] for i in range(len(word))]
    none = len(ranks) + 1
    costs = [ranks.get(pieces[i] + pieces[i + 1], none) for i in range(len(pieces) - 1)]
    while costs:
        low = min(costs)
        if low == none:
            break
        i = costs.index(low)
        pieces[i : i + 2] = [pieces[i] + pieces[i + 1]]
        del costs[i]
        if i < len(costs):
            costs[i] = ranks.get(pieces[i] + pieces[i + 1], none)
        if i:
            costs[i - 1] = ranks.get(pieces[i - 1] + pieces[i], none)
    return [ranks[p] for p in pieces]


def fold_long(word: bytes, ranks: dict[bytes, int]) -> list[int]:
    """The same: a piece is known by its first byte, and a heap has the ranks of neighbours, lowest and leftmost first.

    Entries whose pieces have been joined meanwhile are dropped when they come up.
    """
    n = len(word)
    end, before = list(range(1, n + 1)), list(range(-1, n - 1))  # where a piece ends, where the one before it begins
    alive = bytearray(b"\1") * n
    heap = [(rank, i, i + 2) for i in range(n - 1) if (rank := ranks.get(word[i : i + 2])) is not None]
    heapq.heapify(heap)
    while heap:
        _, i, stop = heapq.heappop(heap)
        if not alive[i] or end[i] == n or end[end[i]] != stop:
            continue
        alive[end[i]] = 0
        end[i] = stop
        if stop < n:
            before[stop] = i
            if (rank := ranks.get(word[i : end[stop]])) is not None:
                heapq.heappush(heap, (rank, i, end[stop]))
        if before[i] >= 0 and (rank := ranks.get(word[before[i] : stop])) is not None:
            heapq.heappush(heap, (rank, before[i], stop))
    out, at = [], 0
    while at < n:
        out.append(ranks[word[at : end[at]]])
        at = end[at]
    return out


class Codec:
    """Ranks, pattern and the cache of a worker."""

    made: dict[tuple[str, str], Codec] = {}

    def __init__(self, path: str, pattern: str):
        import regex

        self.ranks = read_ranks(path)
        self.pieces = {rank: piece for piece, rank in self.ranks.items()}
        self.split = regex.compile(pattern).findall
        self.words: dict[str, tuple[int, ...]] = {}
        CACHES.append(self.words)

    @classmethod
    def of(cls, path: str, pattern: str) -> Codec:
        if (path, pattern) not in cls.made:
            cls.made[path, pattern] = cls(path, pattern)
        return cls.made[path, pattern]

    def encode(self, text: str) -> list[int]:
        if len(self.words) > CACHE_WORDS:
            self.words.clear()
        known, ids = self.words, []
        for word in self.split(text):
            own = known.get(word)
            if own is None:
                own = known[word] = tuple(fold(word.encode(), self.ranks))
            ids.extend(own)
        return ids

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.pieces.__getitem__, ids))


def encode_texts(docs: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row with its ``ids`` and the bytes that they decode to."""
    prepare(docs.sparkSession)
    kind = docs.schema[id_col].dataType.simpleString()

    def run(keys, texts):
        codec = Codec.of(path, pattern)
        ids = [codec.encode(t or "") for t in texts]
        return {id_col: keys, "ids": ids, "decoded": [codec.decode(x) for x in ids]}

    return map_columns(docs, [id_col, text_col], f"`{id_col}` {kind}, ids array<int>, decoded binary", run)


def digest_texts(docs: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Like :func:`encode_texts`, with counts and digests made in the same pass in place of ids and bytes."""
    prepare(docs.sparkSession)
    kind = docs.schema[id_col].dataType.simpleString()

    def run(keys, texts):
        codec = Codec.of(path, pattern)
        counts, of_ids, of_bytes = [], [], []
        for t in texts:
            ids = codec.encode(t or "")
            counts.append(len(ids))
            of_ids.append(hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest())
            of_bytes.append(hashlib.sha256(codec.decode(ids)).hexdigest())
        return {id_col: keys, "n_tokens": counts, "ids_sha256": of_ids, "decoded_sha256": of_bytes}

    return map_columns(docs, [id_col, text_col], f"`{id_col}` {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string", run)


def rank_buckets(ranks: dict[bytes, int], n_buckets: int = 2048) -> list[dict[str, int]]:
    """The rank map, one map from hex piece to rank for each value of crc32 modulo ``n_buckets``."""
    import zlib

    out: list[dict[str, int]] = [{} for _ in range(n_buckets)]
    for piece, rank in ranks.items():
        text = piece.hex().upper()
        out[zlib.crc32(text.encode()) % n_buckets][text] = rank
    return out


def fold_column(word: Column, ranks: dict[bytes, int], n_buckets: int = 2048) -> Column:
    """Ids of a word column by higher-order functions only: an array of hex pieces is folded once per byte."""
    import json

    # read once, when the plan is made: the optimiser folds it to a literal
    maps = F.from_json(F.lit(json.dumps(rank_buckets(ranks, n_buckets))), "array<map<string,int>>")

    def rank(piece: Column) -> Column:
        return F.try_element_at(F.element_at(maps, (F.crc32(piece.cast("binary")) % n_buckets + 1).cast("int")), piece)

    size = F.octet_length(word)
    start = F.when(size == 0, F.array().cast("array<string>")).otherwise(F.transform(F.sequence(F.lit(1), F.greatest(size, F.lit(1))), lambda i: F.substring(F.hex(word.cast("binary")), i * 2 - 1, F.lit(2))))

    def step(pieces: Column, _: Column) -> Column:
        costs = F.zip_with(F.slice(pieces, 1, F.greatest(F.size(pieces) - 1, F.lit(0))), F.slice(pieces, 2, F.greatest(F.size(pieces) - 1, F.lit(0))), lambda a, b: F.coalesce(rank(F.concat(a, b)), F.lit(2**31 - 1)))
        low = F.array_min(costs)
        at = F.array_position(costs, low).cast("int")
        joined = F.concat(
            F.slice(pieces, F.lit(1), at - 1),
            F.array(F.concat(F.element_at(pieces, at), F.element_at(pieces, at + 1))),
            F.slice(pieces, at + 2, F.size(pieces)),
        )
        return F.when(F.coalesce(low, F.lit(2**31 - 1)) == 2**31 - 1, pieces).otherwise(joined)

    folded = F.aggregate(F.sequence(F.lit(1), F.greatest(size, F.lit(1))), start, step)
    return F.transform(folded, rank)


def op7_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from privmine import _tokenizer_assets

    return digest_texts(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)
