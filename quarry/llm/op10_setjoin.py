"""Exact near-duplicate join on word shingles: a size-aware join with light and heavy sets.

A document's set holds the hashes of its distinct five-word shingles. Equal sets are joined first, by a digest. For the rest
an overlap of at least o(n, m) = ceil(p (n + m) / (100 + p)) is the same as a similarity of p per cent.

*Light* sets (size up to a boundary) emit, for each overlap c that some partner size asks for, all their subsets of c
hashes. Sets that share a subset of size c overlap by c, so within a subset all whose sizes allow c are joined to the
smallest set there; that star reaches whatever any pair there would.

*Heavy* sets scan inverted lists of prefixes: under one order of all hashes two similar sets share a hash among the first
n - ceil(p n / 100) + 1 of each. Frequent hashes come last in that order: every hash's count over all documents is taken from
compact sorted blocks, and those above a cut (raised until they fit a bound) go to the workers. The order bears on speed only.

The boundary is the size up to which subsets cost fewer rows than list entries, from the sizes and list lengths found.

Lists are never expanded into all their pairs. First each list joins its members to its smallest one; the best such partner
of each set is verified exactly, and components are formed. Then only pairs of *different* components count, in lists that
hold several. Short lists give such pairs directly; two sets are verified if the prefix hashes they share, with those that
long lists may hide, can make up the overlap. Long lists (families of edited copies, popular passages) are compared in
blocks of bounded size by matrix products, which put out no pairs but links between components.

Links of different components that fail one of these bounds can't exist, so components are exact.

Rows with null doc_id have no component. Rows of one doc_id are one node. Documents without words have the empty set and are
linked with nothing; with fewer words than a shingle the whole sequence is the only shingle.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from quarry.llm import common
from quarry.llm.components import least_members

WORDS = 5
PERCENT = 80
SHORT_LIST = 32
MOST_LIGHT = 16
HOT_BOUND = 1_000_000
RANGE_BYTES = 24_000_000
NEED_BOUND = 2_000_000
BLOCK_SETS, BLOCK_HASHES = 512, 500_000
_LOWER = bytes.maketrans(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz")
_MIX = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5, 0x85EBCA77C2B2AE63], np.uint64)


def shingle_hashes(text: str, k: int = WORDS) -> np.ndarray:
    """Sorted distinct hashes of the k-word shingles of a text."""
    words = text.encode("utf-8", "surrogatepass").translate(_LOWER).split()
    if not words:
        return np.zeros(0, np.uint64)
    if len(words) < k:
        return np.array([xxhash.xxh64_intdigest(b" ".join(words), 1)], np.uint64)
    memo = common.only_cache("word hashes", dict)
    if len(memo) > 250_000:
        memo.clear()
    codes = np.empty(len(words), np.uint64)
    for i, word in enumerate(words):
        code = memo.get(word)
        if code is None:
            code = memo[word] = xxhash.xxh64_intdigest(word)
        codes[i] = code
    m = len(words) - k + 1
    mixed = codes[:m] * _MIX[0]
    for j in range(1, k):
        mixed ^= mixed >> np.uint64(29)
        mixed = (mixed + codes[j : j + m]) * _MIX[j % 5]
    mixed ^= mixed >> np.uint64(32)
    return np.unique(mixed)


def overlap(n, m, p: int):
    return -(-p * (n + m) // (100 + p))


def prefix_length(n: int, p: int) -> int:
    return n - -(-p * n // 100) + 1 if n else 0


def subset_sizes(n: int, p: int) -> list[int]:
    """The overlaps that partners of a set of size n can ask for, as far as the set can hold them."""
    return sorted({c for m in range(-(-p * n // 100), 100 * n // p + 1) if m and (c := overlap(n, m, p)) <= min(n, m)})


def subset_rows(n: int, p: int) -> int:
    return sum(math.comb(n, c) for c in subset_sizes(n, p))


# --- frequent hashes ---------------------------------------------------------------------------------------------------


def frequent_hashes(docs: DataFrame, least: int = SHORT_LIST, bound: int = HOT_BOUND) -> tuple[np.ndarray, np.ndarray]:
    """The upper 40 bits of hashes that more than ``least`` rows hold, with their counts; the cut is raised until at most
    ``bound`` are left. Counts are over all rows, from sorted compressed blocks by range. There are so many ranges that one
    holds the hashes of RANGE_BYTES of text (a few million), whatever the table's size."""
    spark = docs.sparkSession
    size = docs.agg(F.sum(F.octet_length("text").cast("bigint"))).first()[0] or 0
    ranges = max(8, int(spark.conf.get("spark.sql.shuffle.partitions")), -(-size // RANGE_BYTES))

    def emit(parts: list[np.ndarray]) -> pa.RecordBatch:
        keys = np.sort(np.concatenate(parts) >> np.uint64(24))
        cuts = np.searchsorted(keys, (np.arange(1, ranges, dtype=np.uint64) << np.uint64(40)) // np.uint64(ranges))
        packer, rows = zstandard.ZstdCompressor(1), []
        for number, part in enumerate(np.split(keys, cuts)):
            if len(part):
                rows.append((number, packer.compress(np.diff(part, prepend=np.uint64(0)).tobytes())))
        return pa.RecordBatch.from_pydict({"range": pa.array([r[0] for r in rows], pa.int32()), "block": pa.array([r[1] for r in rows], pa.binary())})

    def blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts, held = [], 0
        for batch in batches:
            for text in batch.column(0).to_pylist():
                own = shingle_hashes(text)
                if len(own):
                    parts.append(own)
                    held += len(own)
                if held > 2_000_000:
                    yield emit(parts)
                    parts, held = [], 0
        if parts:
            yield emit(parts)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts: dict[int, list[bytes]] = {}  # compressed until their range has its turn
        unpack = zstandard.ZstdDecompressor()
        for batch in batches:
            for number, block in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                parts.setdefault(number, []).append(block)
        for number in list(parts):
            keys = np.concatenate([np.cumsum(np.frombuffer(unpack.decompress(block), np.uint64), dtype=np.uint64) for block in parts.pop(number)])
            keys.sort()
            first = np.flatnonzero(np.diff(keys, prepend=keys[0] + np.uint64(1)))
            size = np.diff(first, append=len(keys))
            hot = size > least
            yield pa.RecordBatch.from_pydict({"key": pa.array(keys[first[hot]].astype(np.int64)), "n": pa.array(size[hot].astype(np.int64))})

    counted = docs.select(common.text_column()).mapInArrow(blocks, "range int, block binary").repartition(ranges, "range").mapInArrow(count, "key bigint, n bigint")
    counted = common.staged(counted, "frequent")
    by_size = {row["power"]: row["n"] for row in counted.groupBy(F.floor(F.log2("n")).cast("int").alias("power")).agg(F.count("*").alias("n")).collect()}  # at most 64 rows
    cut, total = 64, 0
    for power in sorted(by_size, reverse=True):
        total += by_size[power]
        if total > bound:
            break
        cut = power
    rows = counted.where(F.col("n") >= 2**cut if cut < 63 else F.lit(False)).toArrow()  # at most bound rows
    keys = rows["key"].to_numpy().astype(np.uint64)
    order = np.argsort(keys)
    return keys[order], rows["n"].to_numpy()[order]


# --- sets --------------------------------------------------------------------------------------------------------------


def document_sets(docs: DataFrame, hot: tuple[np.ndarray, np.ndarray], p: int) -> DataFrame:
    """(doc_id, n, digest, prefix, small): size, digest of the set, prefix hashes, and the whole set if it may be light."""
    shared = docs.sparkSession.sparkContext.broadcast(hot)  # at most HOT_BOUND entries

    def make():
        keys, counts = shared.value

        def prefix(own: np.ndarray) -> np.ndarray:
            want = prefix_length(len(own), p)
            if not len(keys):
                return own[:want]
            short = own >> np.uint64(24)
            at = np.minimum(np.searchsorted(keys, short), len(keys) - 1)
            often = np.where(keys[at] == short, counts[at], 0)
            plain = own[often == 0]
            if len(plain) >= want:
                return plain[:want]
            return own[np.lexsort((own, often))[:want]]

        def step(batch: pa.RecordBatch) -> dict:
            sets = [shingle_hashes(text) for text in batch.column(1).to_pylist()]
            as_list = lambda parts: pa.ListArray.from_arrays(pa.array(np.cumsum([0, *map(len, parts)]).astype(np.int32)), pa.array(np.concatenate([np.zeros(0, np.uint64), *parts]).view(np.int64)))
            return {
                "doc_id": batch.column(0), "n": [len(s) for s in sets], "digest": [xxhash.xxh3_128_digest(s.tobytes()) for s in sets],
                "prefix": as_list([prefix(s) for s in sets]), "small": as_list([s if len(s) <= MOST_LIGHT else s[:0] for s in sets]),
            }

        return step

    rows = docs.select(F.col("doc_id").cast("bigint"), common.text_column())
    return common.map_batches(rows, "doc_id bigint,n int,digest binary,prefix array<bigint>,small array<bigint>", make)


def whole_sets(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """(id, own): the sets of the wanted ids; a broadcast of the ids only if there are at most NEED_BOUND."""
    rows = docs.select(F.col("doc_id").cast("bigint").alias("id"), common.text_column().alias("text"))
    wanted = common.staged(wanted.select("id").distinct(), "wanted")
    few = wanted.count() <= NEED_BOUND
    rows = rows.join(F.broadcast(wanted) if few else wanted, "id", "left_semi")

    def make():
        def step(batch: pa.RecordBatch) -> dict:
            sets = [shingle_hashes(text) for text in batch.column(1).to_pylist()]
            return {"id": batch.column(0), "own": pa.ListArray.from_arrays(pa.array(np.cumsum([0, *map(len, sets)]).astype(np.int32)), pa.array(np.concatenate([np.zeros(0, np.uint64), *sets]).view(np.int64)))}

        return step

    return common.staged(common.map_batches(rows, "id bigint,own array<bigint>", make), "whole-sets")


def similarity(docs: DataFrame, pairs: DataFrame) -> DataFrame:
    """pairs (a, b) with their exact overlap and sizes: (a, b, both, na, nb), the greatest overlap for repeated ids."""
    pairs = common.staged(pairs.select("a", "b").distinct(), "pairs")
    sets = whole_sets(docs, pairs.select(F.explode(F.array("a", "b")).alias("id")))
    left = sets.select(F.col("id").alias("a"), F.col("own").alias("x"))
    right = sets.select(F.col("id").alias("b"), F.col("own").alias("y"))
    joined = pairs.join(left, "a").join(right, "b")
    return joined.select("a", "b", F.size(F.array_intersect("x", "y")).alias("both"), F.size("x").alias("na"), F.size("y").alias("nb"))


def similar(found: DataFrame, percent: int) -> DataFrame:
    return found.where(F.lit(100) * F.col("both") >= percent * (F.col("na") + F.col("nb") - F.col("both")))


# --- light sets --------------------------------------------------------------------------------------------------------


def light_links(nodes: DataFrame, boundary: int, p: int) -> DataFrame:
    """(a, b) among sets of size up to boundary: in each subset, a link to its smallest set where the sizes allow it."""

    def make():
        def step(batch: pa.RecordBatch) -> dict:
            ids, sizes, keys, asked = [], [], [], []
            for node, own in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                for c in subset_sizes(len(own), p):
                    for subset in combinations(own, c):
                        ids.append(node)
                        sizes.append(len(own))
                        asked.append(c)
                        keys.append(xxhash.xxh3_128_digest(np.array(subset, np.int64).tobytes()))
            return {"id": ids, "n": sizes, "c": asked, "key": keys}

        return step

    rows = common.staged(common.map_batches(nodes.where(F.col("n").between(1, boundary)).select("id", "small"), "id bigint,n int,c int,key binary", make), "subsets")
    first = rows.groupBy("c", "key").agg(F.min(F.struct("n", "id")).alias("least"), F.count("*").alias("size")).where("size > 1")
    joined = rows.join(first.select("c", "key", F.col("least.n").alias("least_n"), F.col("least.id").alias("a")), ["c", "key"])
    asks = F.ceil(p * (F.col("n") + F.col("least_n")) / F.lit(float(100 + p)) - 1e-9)
    return joined.where((F.col("id") != F.col("a")) & (asks <= F.col("c"))).select("a", F.col("id").alias("b")).distinct()


def boundary_by_cost(nodes: DataFrame, p: int, most: int = MOST_LIGHT) -> int:
    """The boundary up to ``most`` with the fewest rows: subsets of light sets, list entries met by heavy ones."""
    small = nodes.where(F.col("n").between(1, most))
    lengths = small.select(F.explode("prefix").alias("hash"), "n").groupBy("hash").agg(F.count("*").alias("size"), *(F.sum((F.col("n") == n).cast("int")).alias(f"n{n}") for n in range(1, most + 1)))
    met = lengths.agg(*(F.sum(F.col("size") * F.col(f"n{n}")).alias(f"n{n}") for n in range(1, most + 1))).first()
    counts = {row["n"]: row["sets"] for row in small.groupBy("n").agg(F.count("*").alias("sets")).collect()}  # at most ``most`` rows

    def cost(boundary: int) -> float:
        both = -(-p * boundary // 100)
        light = sum(counts.get(n, 0) * subset_rows(n, p) for n in range(1, boundary + 1))
        heavy = sum(2 * counts.get(n, 0) * prefix_length(n, p) + (met[f"n{n}"] or 0) for n in range(max(1, both), most + 1))
        return light + heavy

    return min(range(most + 1), key=cost)


# --- heavy sets --------------------------------------------------------------------------------------------------------


def shared_lists(nodes: DataFrame, boundary: int, p: int) -> DataFrame:
    """(hash, id, n, first, first_n, long): entries of the prefix lists that hold several sets, with the list's smallest
    set. Lists are sorted streams; none is held in memory. ``long`` marks those above SHORT_LIST."""
    rows = nodes.where(F.col("n") >= max(1, -(-p * (boundary + 1) // 100))).select(F.explode("prefix").alias("hash"), F.col("n").cast("int").alias("n"), "id")
    rows = rows.repartition("hash").sortWithinPartitions("hash", "n", "id")
    names = ("hash", "id", "n", "first", "first_n", "long")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [np.zeros(0, np.int64)] * 3  # hash, n, id of the list that is still open
        known = None  # (hash, first, first_n) of an open list that is long already

        def out(h, n, i, first, first_n, long):
            return pa.RecordBatch.from_arrays([pa.array(h), pa.array(i), pa.array(n.astype(np.int32)), pa.array(first), pa.array(first_n.astype(np.int32)), pa.array(long)], names=list(names))

        def full(h, n, i):
            if not len(h):
                return None
            begin = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]]))
            size = np.diff(begin, append=len(h))
            keep = np.repeat(size > 1, size)
            if not keep.any():
                return None
            at = np.repeat(begin, size)[keep]
            return out(h[keep], n[keep], i[keep], i[at], n[at], np.repeat(size > SHORT_LIST, size)[keep])

        for batch in batches:
            h, n, i = (batch.column(k).to_numpy(zero_copy_only=False).astype(np.int64) for k in range(3))
            if known is not None:
                rest = int(np.searchsorted(h != known[0], True)) if (h != known[0]).any() else len(h)
                if rest:
                    yield out(h[:rest], n[:rest], i[:rest], np.full(rest, known[1]), np.full(rest, known[2]), np.ones(rest, bool))
                h, n, i = h[rest:], n[rest:], i[rest:]
                if not len(h):
                    continue
                known = None
            h, n, i = (np.concatenate(x) for x in zip(held, (h, n, i), strict=True))
            tail = len(h) - int((h[::-1] != h[-1]).argmax()) if (h != h[-1]).any() else 0
            if (done := full(h[:tail], n[:tail], i[:tail])) is not None:
                yield done
            held = [h[tail:], n[tail:], i[tail:]]
            if len(held[0]) > SHORT_LIST:
                known = (held[0][0], held[2][0], held[1][0])
                yield full(*held)
                held = [np.zeros(0, np.int64)] * 3
        if (done := full(*held)) is not None:
            yield done

    return rows.mapInArrow(run, "hash bigint, id bigint, n int, first bigint, first_n int, long boolean")


def within(n, m, p: int):
    """Sizes n and m can be similar."""
    return (p * n <= 100 * m) & (p * m <= 100 * n)


def star_links(docs: DataFrame, lists: DataFrame, p: int) -> DataFrame:
    """(a, b): each set with the smallest set of most of its lists, where they are similar."""
    stars = lists.where((F.col("id") != F.col("first")) & within(F.col("n"), F.col("first_n"), p))
    counted = stars.groupBy("id", "first").agg(F.count("*").alias("shared"), F.first("n").alias("n"))
    best = counted.where(25 * F.col("shared") >= F.col("n")).groupBy("id").agg(F.max(F.struct("shared", F.col("first").alias("a"))).alias("best"))
    return similar(similarity(docs, best.select("best.a", F.col("id").alias("b"))), p).select("a", "b").distinct()


def other_links(docs: DataFrame, lists: DataFrame, stars: DataFrame, p: int) -> DataFrame:
    """(a, b): all further links between different components of ``stars``; a superset of what joins them is not needed."""
    parts = least_members(stars)
    known = common.staged(lists.join(parts, "id", "left").select("hash", "id", "n", "long", F.coalesce("component", "id").alias("component")), "lists")
    several = known.groupBy("hash").agg(F.min("component").alias("low"), F.max("component").alias("high")).where("low <> high").select("hash")
    mixed = common.staged(known.join(several, "hash", "left_semi"), "mixed")
    hidden = mixed.where("long").groupBy("id").agg(F.count("*").alias("hidden"))

    short = mixed.where("not long").join(hidden, "id", "left").withColumn("hidden", F.coalesce("hidden", F.lit(0)))
    left = short.select("hash", *(F.col(c).alias(f"{c}_a") for c in ("id", "n", "component", "hidden")))
    right = short.select("hash", *(F.col(c).alias(f"{c}_b") for c in ("id", "n", "component", "hidden")))
    pairs = left.join(right, "hash").where((F.col("id_a") < F.col("id_b")) & (F.col("component_a") != F.col("component_b")) & within(F.col("n_a"), F.col("n_b"), p))
    pairs = pairs.groupBy("id_a", "id_b").agg(F.count("*").alias("shared"), *(F.first(c).alias(c) for c in ("n_a", "n_b", "hidden_a", "hidden_b")))
    pairs = pairs.where(F.col("shared") + F.least("hidden_a", "hidden_b") >= least_shared(F.col("n_a"), F.col("n_b"), p)).select(F.col("id_a").alias("a"), F.col("id_b").alias("b"))
    found = similar(similarity(docs, pairs), p).select("a", "b")

    long = mixed.where("long")
    if long.isEmpty():
        return found
    return found.unionByName(long_links(docs, long, p))


def least_shared(n, m, p: int):
    """Prefix hashes that two similar sets of these sizes must share at least, as a column."""
    up = lambda x, whole: F.ceil(x / F.lit(float(whole)) - 1e-9)
    return up(p * (n + m), 100 + p) - F.greatest(up(p * n, 100), up(p * m, 100)) + 1


def long_links(docs: DataFrame, long: DataFrame, p: int) -> DataFrame:
    """Links between different components whose shared prefix hashes are all in long lists.

    Such sets share several of them, at least as many as their sizes ask for, so each set need only stay in its first lists
    (by hash) up to that many before the end. What is left of a list is cut into blocks of bounded size; each pair of blocks
    is compared by a product of 0/1 matrices, and only links that join components not yet joined there come out.
    """
    spans = long.groupBy("hash").agg(F.min("n").alias("low"), F.max("n").alias("high"))
    rows = long.join(spans, "hash")
    n = F.col("n")
    larger, smaller = F.least("high", F.floor(100 * n / F.lit(float(p)) + 1e-9)), F.greatest("low", F.ceil(p * n / F.lit(100.0) - 1e-9))
    need = F.greatest(F.least(least_shared(n, larger, p), least_shared(n, smaller, p)) - 1, F.lit(1))  # 1 less, for rounding between the ends
    mine = Window.partitionBy("id")
    rows = rows.withColumn("need", F.min(need).over(mine)).withColumn("lists", F.count("*").over(mine)).withColumn("place", F.row_number().over(mine.orderBy("hash")))
    rows = common.staged(rows.where("place <= lists - need + 1").select("hash", "id", "n", "component"), "long-lists")
    sizes = rows.groupBy("hash").agg(F.greatest(F.ceil(F.count("*") / BLOCK_SETS), F.ceil(F.sum("n") / BLOCK_HASHES)).cast("int").alias("blocks"))
    own = rows.join(sizes, "hash").join(whole_sets(docs, rows.select("id")), "id").withColumn("block", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int"))
    dealt = own.select("id", "component", "own", "hash", "block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other"))
    dealt = dealt.select("id", "component", "own", "hash", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"))

    def compare(group: pa.Table) -> pa.Table:
        ids, parts = group["id"].to_numpy(), group["component"].to_numpy()
        lists = group["own"].combine_chunks()
        flat, ends = lists.flatten().to_numpy(), lists.offsets.to_numpy()
        n = np.diff(ends)
        row = np.repeat(np.arange(len(n)), n)
        names, column, met = np.unique(flat[ends[0] : ends[-1]], return_inverse=True, return_counts=True)
        column = np.where(met > 1, np.cumsum(met > 1) - 1, -1)[column]
        row, column, wide = row[column >= 0], column[column >= 0], int((met > 1).sum())
        both = np.zeros((len(n), len(n)), np.float32)
        order = np.argsort(column, kind="stable")
        row, column = row[order], column[order]
        for at in range(0, wide, 2048):
            x, y = np.searchsorted(column, (at, at + 2048))
            marks = np.zeros((len(n), min(2048, wide - at)), np.float32)
            marks[row[x:y], column[x:y] - at] = 1
            both += marks @ marks.T
        linked = 100 * both >= p * (n[:, None] + n[None, :] - both)
        linked &= parts[:, None] != parts[None, :]
        root = {}

        def find(x):
            while root.setdefault(x, x) != x:
                root[x] = x = root[root[x]]
            return x

        out = []
        for x, y in zip(*np.nonzero(np.triu(linked, 1)), strict=True):
            u, v = find(parts[x]), find(parts[y])
            if u != v:
                root[u] = v
                out.append((ids[x], ids[y]))
        return pa.table({"a": pa.array([x for x, _ in out], pa.int64()), "b": pa.array([y for _, y in out], pa.int64())})

    return dealt.groupBy("hash", "i", "j").applyInArrow(compare, "a bigint, b bigint").distinct()


# --- the whole join ----------------------------------------------------------------------------------------------------


def near_duplicates(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """(doc_id, n_shingles, component_id) for every row; component_id is the least doc_id reachable by links."""
    spark = docs.sparkSession
    common.small_batches(spark)
    sets = common.staged(document_sets(docs, frequent_hashes(docs), percent), "sets")
    filled = sets.where("n > 0 and doc_id is not null")
    equal = common.staged(filled.groupBy("digest").agg(F.min("doc_id").alias("id")), "equal")
    nodes = common.staged(filled.join(equal.select(F.col("id").alias("doc_id")).distinct(), "doc_id", "left_semi").select(F.col("doc_id").alias("id"), "n", "prefix", "small"), "nodes")
    boundary = boundary_by_cost(nodes, percent)
    links = light_links(nodes, boundary, percent)
    lists = common.staged(shared_lists(nodes, boundary, percent), "shared-lists")
    stars = common.staged(star_links(docs, lists, percent), "stars")
    links = links.unionByName(stars).unionByName(other_links(docs, lists, stars, percent))
    same_id = filled.join(equal, "digest").where("doc_id <> id").select(F.col("doc_id").alias("a"), F.col("id").alias("b"))
    parts = least_members(links.unionByName(same_id))
    out = sets.select("doc_id", "n").join(parts, sets["doc_id"] == parts["id"], "left")
    return out.select("doc_id", F.col("n").cast("bigint").alias("n_shingles"), F.coalesce("component", "doc_id").alias("component_id"))


def keep_one(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """The rows of docs, with all their columns, that stay when each component keeps the document with the least doc_id.
    Rows of one doc_id are one document, of which one row stays; rows with a null doc_id stay."""
    parts = common.staged(near_duplicates(docs, percent), "parts")
    kept = common.without(docs, parts.where("component_id <> doc_id"))
    twice = parts.where("doc_id is not null and component_id = doc_id").groupBy("doc_id").agg(F.count("*").alias("rows")).where("rows > 1").select("doc_id")
    twice = common.staged(twice, "twice")
    if twice.isEmpty():
        return kept
    again = kept.join(twice, "doc_id", "left_semi").dropDuplicates(["doc_id"])
    return common.without(kept, twice).unionByName(again)


def op10_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components of documents by shingle similarity of 80 per cent."""
    return near_duplicates(common.table(spark, sf_dir, "documents"))
