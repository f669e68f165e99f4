"""Exact join of word-shingle sets by Jaccard similarity, with skipping from set relations.

Two sets link if ``100 * intersection >= 85 * union``. Nothing is approximate but for 64-bit hashes of
shingles. Steps:

1. Equal sets become one class (a 128-bit digest of the sorted set). Only class representatives go on.
2. Index lists. A set is cut into segments by hash of its members, so many that two linked sets must have
   an equal, non-empty segment: linked sets differ in at most K members, K follows from their size class,
   and there are K + 1 + E segments, where only a set with more than E empty segments lists those, too.
   A list belongs to a segment's position, its content and a size class, so lists of other positions and
   sizes are skipped unread. Shingles that a sample shows to be common stay out of the segments, so a
   passage that thousands of documents share makes no long list. Lists travel packed, 16 bytes an entry, and
   go from the disks once their pairs are known; of texts only those of clusters are shuffled after that.
3. Connected candidates form clusters; a cluster's sets meet in one task, or by size class and then block
   by block if it has more than ``BLOCK`` sets, so no task gets an unbounded group.
4. Within a cluster sets are numbered by size, those of a size by their smallest hash, so that near copies
   are neighbours. Members of the posting lists of their shingles are ascending numbers: of a list only the
   part is read that lies behind the set itself and within the size bound, found by position. The overlaps of
   a set with the others are derived from those of the set handled before it (its answers less the postings
   of members it lacks, plus those of members it adds) whenever that reads fewer lists; the part of its
   bound that the set before did not reach is read from its own lists.
5. Only links that join two parts leave a task; links are counted, not listed.

Null ids: the row stays, with no component and no links. Null and empty texts, or texts without words:
empty set, linked with nothing, own component. Fewer than four words: the whole sequence is one shingle.
Rows that repeat an id are one node of the graph, each row gives a row. An empty table gives none.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from privmine.llm.common import CACHES, slices, tidy
from privmine.llm.graph import components
from privmine.session import cut_lineage, free_shuffles, prepare, table

SHINGLE = 4
PERCENT = 85
#: Most sets of one side of a block of a cluster.
BLOCK = 2000
#: Entries of index lists that a bucket is meant to hold.
BUCKET_ENTRIES = 500_000
CACHE_WORDS = 250_000
#: Entries that a task holds before it packs them.
LISTED = 600_000
#: Documents of the sample in which common shingles are looked for, their least count there, and most of them.
SAMPLE_ROWS = 5000
COMMON = 4
COMMON_ROWS = 200_000
#: Ids up to which those of rows that are to stay or to go are broadcast.
LOSER_ROWS = 4_000_000


def mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


class Words(dict):
    """Hashes of words, made when first asked for."""

    def __missing__(self, word: bytes) -> int:
        import xxhash

        if len(self) > CACHE_WORDS:
            self.clear()
        self[word] = out = xxhash.xxh3_64_intdigest(word)
        return out


WORDS = Words()
CACHES.append(WORDS)


def shingles(text: str | None, width: int = SHINGLE) -> np.ndarray:
    """Sorted hashes of the distinct shingles."""
    # lower() of bytes folds A-Z alone, and split() of bytes takes just the six white-space characters
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    codes = np.fromiter(map(WORDS.__getitem__, words), np.uint64, len(words))
    n = max(1, len(codes) - width + 1)
    out = np.full(n, np.uint64(min(len(codes), width)))
    for k in range(min(width, len(codes))):
        out = out * np.uint64(0x9E3779B97F4A7C15) + codes[k : k + n]
    return np.unique(mix(out))


class SizeClasses:
    """Bounds of size classes: what links with a set of a class is in it or in one beside it."""

    def __init__(self, percent: int = PERCENT):
        self.percent, self.bounds = percent, [1]

    def of(self, n: int) -> int:
        while self.bounds[-1] <= n:
            self.bounds.append(self.bounds[-1] * 100 // self.percent + 1)
        return int(np.searchsorted(self.bounds, n, side="right")) - 1

    def segments(self, group: int) -> tuple[int, int]:
        """Segments for sets of which the smaller is of class ``group``, and empty ones that needn't be listed."""
        most = self.bounds[group + 1] - 1
        differ = (100 - self.percent) * most // self.percent
        spare = 1 + differ // 8
        return (differ + 1 + spare, spare) if differ else (0, 0)


def signatures(members: np.ndarray, classes: SizeClasses, common: np.ndarray) -> np.ndarray:
    """One hash for each (group, segment, content) that the set lists.

    Sets that differ in K members differ in K at most of those that are not ``common``, whatever ``common``
    is. So segments are made of the other members first; a set with too many segments that are then empty
    lists the segments with all members, too. Two such sets meet in these, all other pairs in the first.
    """
    own, out = classes.of(len(members)), []
    at = np.minimum(np.searchsorted(common, members), max(0, len(common) - 1))
    rare = members[common[at] != members] if len(common) else members
    place_of = mix(members ^ np.uint64(0xA5A5A5A5))
    rare_place = place_of[common[at] != members] if len(common) else place_of
    for group in (own - 1, own):
        count, spare = classes.segments(group) if group >= 0 else (0, 0)
        if not count:
            continue  # sets so small link only if they are equal
        filled = listed(rare, rare_place, group, count, 0)
        out.append(filled)
        if count - len(filled) > spare:
            out.append(listed(members, place_of, group, count, 1, spare))
    return np.concatenate(out) if out else np.zeros(0, np.uint64)


def listed(members: np.ndarray, place_of: np.ndarray, group: int, count: int, scheme: int, spare: int | None = None) -> np.ndarray:
    """Hashes of the segments with members, and of the empty ones if there are more than ``spare``."""
    if not len(members):
        at, content = np.zeros(0, np.int64), np.zeros(0, np.uint64)
    else:
        place = (place_of % np.uint64(count)).astype(np.int64)
        order = np.argsort(place, kind="stable")
        place = place[order]
        first = np.flatnonzero(np.concatenate([[True], place[1:] != place[:-1]]))
        content, at = np.add.reduceat(mix(members[order] + np.uint64(0x51ED270B)), first), place[first]
    if spare is not None and count - len(at) > spare:
        empty = np.setdiff1d(np.arange(count), at)
        at, content = np.concatenate([at, empty]), np.concatenate([content, np.zeros(len(empty), np.uint64)])
    return mix(content + mix(np.uint64((2 * group + scheme) << 32) + at.astype(np.uint64)))


def common_shingles(docs: DataFrame, n: int, id_col: str, text_col: str, width: int) -> np.ndarray:
    """Shingles that many documents of a bounded sample hold, sorted.

    Which shingles these are decides only how long the index lists get: any choice gives the same links.
    """

    def run(batches):
        held = []
        for part in slices(batches):
            held += [shingles(t, width) for t in part.column(1).to_pylist()]
        keys, counts = np.unique(np.concatenate(held) if held else np.zeros(0, np.uint64), return_counts=True)
        for at in range(0, len(keys), 50_000):
            yield pa.RecordBatch.from_arrays([pa.array(keys[at : at + 50_000].view(np.int64)), pa.array(counts[at : at + 50_000])], names=["shingle", "n"])

    share = math.ceil(min(1.0, SAMPLE_ROWS / max(n, 1)) * 1_000_000)
    some = docs.where(F.pmod(F.xxhash64(F.lit("sample"), id_col), F.lit(1_000_000)) < share).select(id_col, text_col)
    counts = some.mapInArrow(tidy(run), "shingle long, n long").groupBy("shingle").agg(F.sum("n").alias("n")).where(F.col("n") >= COMMON)
    rows = counts.orderBy(F.desc("n"), "shingle").limit(COMMON_ROWS).select("shingle").toArrow()
    return np.sort(rows.column(0).to_numpy().astype(np.int64).view(np.uint64))


def described(docs: DataFrame, id_col: str, text_col: str, width: int) -> DataFrame:
    """(id, size, digest of the set, null if empty)."""

    def run(batches):
        import xxhash

        for part in slices(batches):
            sets = [shingles(t, width) for t in part.column(1).to_pylist()]
            digests = [xxhash.xxh3_128_digest(s.tobytes()) if len(s) else None for s in sets]
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array([len(s) for s in sets], pa.int64()), pa.array(digests, pa.binary())], names=["id", "size", "digest"])

    return docs.select(F.col(id_col).cast("long").alias("id"), text_col).mapInArrow(tidy(run), "id long, size long, digest binary")


def index_lists(docs: DataFrame, id_col: str, text_col: str, width: int, percent: int, n_buckets: int, common: np.ndarray) -> DataFrame:
    """(bucket, hashes, ids), packed; equal sets of a task are listed once."""

    def run(batches):
        import xxhash

        classes, seen = SizeClasses(percent), set()
        hashes: list[np.ndarray] = []
        ids: list[np.ndarray] = []

        def packed():
            key, who = np.concatenate(hashes), np.concatenate(ids)
            bucket = (key % np.uint64(n_buckets)).astype(np.int32)
            order = np.argsort(bucket, kind="stable")
            cuts = np.concatenate([[0], np.cumsum(np.bincount(bucket, minlength=n_buckets))])
            key, who = key[order], who[order]
            hashes.clear()
            ids.clear()
            some = [b for b in range(n_buckets) if cuts[b] < cuts[b + 1]]
            for at in range(0, len(some), 64):
                part = some[at : at + 64]
                yield pa.RecordBatch.from_arrays([pa.array(part, pa.int32()), *(pa.array([x[cuts[b] : cuts[b + 1]].tobytes() for b in part], pa.binary()) for x in (key, who))], names=["bucket", "hashes", "ids"])

        for part in slices(batches):
            for key, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                members = shingles(text, width)
                if not len(members) or (digest := xxhash.xxh3_128_digest(members.tobytes())) in seen:
                    continue
                seen.add(digest)
                hashes.append(signatures(members, classes, common))
                ids.append(np.full(len(hashes[-1]), key, np.int64))
            if sum(map(len, hashes)) > LISTED:
                yield from packed()
        if hashes:
            yield from packed()

    rows = docs.where(F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias("id"), text_col)
    return rows.mapInArrow(tidy(run), "bucket int, hashes binary, ids binary")


def stars(lists: DataFrame, n_buckets: int) -> DataFrame:
    """(u, v): the first set of each index list and each other set of it.

    Near copies share most of their lists, and the same pair comes from many of them. Pairs therefore leave
    the tasks packed, too, and become rows only after equal ones have met.
    """

    def columns(batches, k):
        out = [np.frombuffer(x, np.int64) for part in batches for x in part.column(k).to_pylist()]
        return np.concatenate(out) if out else np.zeros(0, np.int64)

    def met(batches):
        batches = list(batches)
        key, who = columns(batches, 1), columns(batches, 2)
        batches.clear()
        order = np.argsort(key, kind="stable")
        key = key[order]
        who = who[order]
        del order
        same = np.flatnonzero(key[1:] == key[:-1]) + 1
        first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
        root = who[first[np.searchsorted(first, same, side="right") - 1]] if len(same) else who[:0]
        pairs = np.unique(np.stack([root, who[same]], axis=1)[root != who[same]], axis=0)
        bucket = (mix(pairs[:, 1].astype(np.uint64)) % np.uint64(n_buckets)).astype(np.int32)
        order = np.argsort(bucket, kind="stable")
        pairs, cuts = pairs[order], np.concatenate([[0], np.cumsum(np.bincount(bucket, minlength=n_buckets))])
        some = np.flatnonzero(np.diff(cuts)).tolist()
        yield pa.RecordBatch.from_arrays([pa.array(some, pa.int32()), *(pa.array([pairs[cuts[x] : cuts[x + 1], k].tobytes() for x in some], pa.binary()) for k in (0, 1))], names=["bucket", "u", "v"])

    def unique(batches):
        batches = list(batches)
        pairs = np.unique(np.stack([columns(batches, 1), columns(batches, 2)], axis=1), axis=0)
        for at in range(0, len(pairs), 50_000):
            part = pairs[at : at + 50_000]
            yield pa.RecordBatch.from_arrays([pa.array(part[:, 0]), pa.array(part[:, 1])], names=["u", "v"])

    packed = lists.repartition(n_buckets, "bucket").mapInArrow(tidy(met), "bucket int, u binary, v binary")
    return packed.repartition(n_buckets, "bucket").mapInArrow(tidy(unique), "u long, v long")


def take_ranges(starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """All positions of the given ranges, one after the other."""
    sizes = ends - starts
    keep = sizes > 0
    starts, sizes = starts[keep], sizes[keep]
    if not len(sizes):
        return np.zeros(0, np.int64)
    steps = np.ones(int(sizes.sum()), np.int64)
    steps[0] = starts[0]
    steps[np.cumsum(sizes)[:-1]] = starts[1:] - (starts[:-1] + sizes[:-1] - 1)
    return np.cumsum(steps)


def linked(sets: list[np.ndarray], percent: int = PERCENT, read: list[int] | None = None):
    """For each set i that links with larger ones (or later ones of its size): i, and an array of those.

    ``read`` gets the number of list entries that each set reads.
    """
    sizes = np.array([len(s) for s in sets])
    by_size = np.lexsort(([int(s[0]) if len(s) else 0 for s in sets], sizes))
    n = len(sets)
    owner = np.repeat(np.arange(n), sizes[by_size])
    members, number = np.unique(np.concatenate([sets[i] for i in by_size]), return_inverse=True)
    cuts = np.concatenate([[0], np.cumsum(sizes[by_size])])
    order = np.argsort(number, kind="stable")
    posting = owner[order]
    places = number[order] * n + posting  # ascending: by list, then by owner
    size = sizes[by_size]
    shared = np.bincount(number, minlength=len(members)) > 1
    # base[j]: how many members set j shares with the anchor, for the numbers j up to ``reach``
    anchor, base, reach = np.zeros(0, np.int64), np.zeros(n, np.int64), 0

    def overlaps(which: np.ndarray, low: int, high: int) -> np.ndarray:
        """How often each number from ``low`` to ``high`` is in the given lists; no other entry is touched."""
        begin, end = np.searchsorted(places, which * n + low), np.searchsorted(places, which * n + high)
        if read is not None:
            read.append(int((end - begin).sum()))
        return np.bincount(posting[take_ranges(begin, end)] - low, minlength=high - low)

    for i in range(n - 1):
        own = number[cuts[i] : cuts[i + 1]]
        own = own[shared[own]]
        last = int(np.searchsorted(size, size[i] * 100 // percent, side="right"))
        if last <= i + 1 or not len(own):
            continue
        if last - i > 8:
            low, more, less = i + 1, np.setdiff1d(own, anchor, assume_unique=True), np.setdiff1d(anchor, own, assume_unique=True)
            if low < reach and len(more) + len(less) < len(own):
                base[low:reach] += overlaps(more, low, reach) - overlaps(less, low, reach)
                low = reach
            if low < last:
                base[low:last] = overlaps(own, low, last)
            anchor, reach, common = own, last, base[i + 1 : last]
        else:
            common = np.array([len(np.intersect1d(own, number[cuts[j] : cuts[j + 1]], assume_unique=True)) for j in range(i + 1, last)])
        hit = np.flatnonzero(100 * common >= percent * (size[i] + size[i + 1 : last] - common)) + i + 1
        if len(hit):
            yield int(by_size[i]), by_size[hit]


def verified(members: DataFrame, width: int, percent: int) -> DataFrame:
    """From (cluster, group, i, j, block, class, id, weight, text): joining links (a, b, null) and link counts (a, null, n)."""

    def solve(key, rows):
        ids, blocks, own, weights, sets = (list(x) for x in zip(*rows))
        blocks, own, weights = np.array(blocks), np.array(own), np.array(weights)
        part, counts, pairs = np.arange(len(ids)), np.zeros(len(ids), np.int64), []
        for i, hit in linked(sets, percent):
            if key[2] != key[3]:  # pairs within a block belong to the task of that block
                hit = hit[blocks[hit] != blocks[i]]
            if key[1] != -2:  # and pairs of the larger class to the group of that class
                hit = hit[np.minimum(own[hit], own[i]) == key[1]]
            counts[i] += weights[hit].sum()
            counts[hit] += weights[i]
            apart = hit[part[hit] != part[i]]
            if len(apart):  # one link for each part that joins
                others, first = np.unique(part[apart], return_index=True)
                pairs += [(i, int(j)) for j in apart[first]]
                part[np.isin(part, others)] = part[i]
        some = np.flatnonzero(counts)
        return [ids[a] for a, _ in pairs] + [ids[k] for k in some], [ids[b] for _, b in pairs] + [None] * len(some), [None] * len(pairs) + [int(counts[k]) for k in some]

    def run(batches):
        key, rows = None, []
        for part in slices(batches):
            a, b, n = [], [], []
            for cluster, group, i, j, block, own, who, weight, text in zip(*(c.to_pylist() for c in part.columns)):
                if (cluster, group, i, j) != key:
                    if len(rows) > 1:
                        for total, more in zip((a, b, n), solve(key, rows)):
                            total += more
                    key, rows = (cluster, group, i, j), []
                rows.append((who, block, own, weight, shingles(text, width)))
            if a:
                yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in (a, b, n)], names=["a", "b", "n"])
        if len(rows) > 1:
            a, b, n = solve(key, rows)
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in (a, b, n)], names=["a", "b", "n"])

    return members.mapInArrow(tidy(run), "a long, b long, n long")


def few(ids: DataFrame) -> bool:
    """Whether ``ids`` may be broadcast."""
    return ids.limit(LOSER_ROWS + 1).count() <= LOSER_ROWS


def representatives(texts: DataFrame, of_class: DataFrame) -> DataFrame:
    """``texts`` without ids that represent no class; no text is shuffled for it, so where neither those ids nor the others are few, all stay."""
    known = of_class.where("rep is not null").groupBy("id").agg(F.max(F.col("id") == F.col("rep")).alias("own"))
    ours, others = known.where("own").select("id"), known.where("not own").select("id")
    if few(others):
        return texts.join(F.broadcast(others), "id", "left_anti")
    return texts.join(F.broadcast(ours), "id", "left_semi") if few(ours) else texts


def join_sets(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = SHINGLE, percent: int = PERCENT, block: int = BLOCK) -> DataFrame:
    """(id, n_shingles, component_id, n_links) of every row."""
    spark = prepare(docs.sparkSession)
    all_sets = cut_lineage(described(docs, id_col, text_col, width))
    equal = all_sets.where("digest is not null and id is not null").groupBy("digest").agg(F.min("id").alias("rep"), F.count(F.lit(1)).alias("copies"))
    of_class = cut_lineage(all_sets.join(equal, "digest", "left").select("id", "size", "rep", "copies"))
    total = of_class.agg(F.sum("size")).first()[0] or 0
    n_buckets = max(int(spark.conf.get("spark.sql.shuffle.partitions")), math.ceil(0.6 * total / BUCKET_ENTRIES))
    common = common_shingles(docs, of_class.count(), id_col, text_col, width)
    texts = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    near = stars(index_lists(representatives(texts, of_class), "id", "text", width, percent, n_buckets, common), n_buckets)
    reps = of_class.where("rep is not null").select("id", "rep").distinct()
    edges = near.join(reps.select(F.col("id").alias("u"), F.col("rep").alias("a")), "u").join(reps.select(F.col("id").alias("v"), F.col("rep").alias("b")), "v")
    edges = cut_lineage(edges.where("a <> b").select(F.col("a").alias("u"), F.col("b").alias("v")).distinct())
    free_shuffles(spark)  # the index lists, more than all that follows
    clusters = components(edges)
    clusters = cut_lineage(clusters.select(F.col("component").alias("cluster"), F.col("node").alias("id")))
    # a cluster of more sets than a block is split by size class: sets meet in the class of the smaller one
    bounds = SizeClasses(percent)
    bounds.of((of_class.agg(F.max("size")).first()[0] or 0) + 1)
    size_class = F.size(F.filter(F.lit(bounds.bounds), lambda b: b <= F.col("size"))) - 1
    sets = of_class.where("id = rep").select("id", F.col("copies").alias("weight"), size_class.alias("class")).dropDuplicates(["id"])
    sizes = clusters.groupBy("cluster").agg((F.count(F.lit(1)) > block).alias("large"))
    placed = clusters.join(sizes, "cluster").join(sets, "id")
    placed = placed.withColumn("group", F.explode(F.when(F.col("large"), F.array(F.col("class") - 1, F.col("class"))).otherwise(F.array(F.lit(-2)))))
    blocks = placed.groupBy("cluster", "group").agg(F.ceil(F.count(F.lit(1)) / F.lit(block)).cast("int").alias("blocks"), F.count(F.lit(1)).alias("_n")).where("_n > 1").drop("_n")
    placed = placed.join(blocks, ["cluster", "group"]).withColumn("block", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int"))
    meet = clusters.select("id").distinct()
    if few(meet):
        texts = texts.join(F.broadcast(meet), "id", "left_semi")
    meeting = placed.join(texts, "id").withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    meeting = meeting.select("cluster", "group", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"), "block", "class", "id", "weight", "text")
    found = cut_lineage(verified(meeting.repartition("cluster", "group", "i", "j").sortWithinPartitions("cluster", "group", "i", "j"), width, percent))
    free_shuffles(spark)
    joined = components(found.where("b is not null").select(F.col("a").alias("u"), F.col("b").alias("v")))
    links = found.where("n is not null").groupBy("a").agg(F.sum("n").alias("n"))
    known = joined.select(F.col("node").alias("rep"), "component").join(links.select(F.col("a").alias("rep"), "n"), "rep", "full_outer")
    return of_class.join(known, "rep", "left").select(
        F.col("id").alias(id_col),
        F.col("size").alias("n_shingles"),
        F.coalesce("component", "rep", "id").alias("component_id"),
        (F.coalesce("n", F.lit(0)) + F.coalesce(F.col("copies") - 1, F.lit(0))).alias("n_links"),
    )


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """The rows of ``docs`` whose id is the smallest of its component, all columns as they were."""
    losers = cut_lineage(join_sets(docs, id_col, text_col, **options).where(F.col("component_id") < F.col(id_col)).select(id_col).distinct())
    if few(losers):
        losers = F.broadcast(losers)
    return docs.join(losers, id_col, "left_anti").select(*docs.columns)


#: The same result by all pairs that share a shingle, for small tables.
ORACLE_SQL = """with recursive
words as (select doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') as w from documents),
sets as (select doc_id, case when len(w) = 0 then [] else list_distinct(list_transform(range(1, greatest(1, len(w) - 3) + 1), lambda i: array_to_string(list_slice(w, i, i + 3), ' '))) end as s from words),
sizes as (select doc_id, len(s) as n from sets),
members as (select doc_id, unnest(s) as x from sets),
meeting as (select a.doc_id as a, b.doc_id as b, count(*) as o from members a join members b on a.x = b.x and a.doc_id < b.doc_id group by 1, 2),
links as (select a, b from meeting join sizes p on p.doc_id = a join sizes q on q.doc_id = b where 100 * o >= 85 * (p.n + q.n - o)),
both_ways as (select a, b from links union all select b, a from links),
reach as (select doc_id, doc_id as other from sizes union select r.doc_id, w.b from reach r join both_ways w on w.a = r.other)
select s.doc_id, s.n as n_shingles, (select min(other) from reach r where r.doc_id = s.doc_id) as component_id, (select count(*) from both_ways w where w.a = s.doc_id) as n_links from sizes s"""


def op3_set_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return join_sets(table(spark, sf_dir, "documents"))
