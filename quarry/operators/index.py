"""The stored index of pair counts: one pruned scan finds all neighbours of a word.

Rows (w, v, cnt, by_rating) are kept both ways round, in folders by a hash of w, sorted by w and v in each file, so a look-up
reads the folders of its words and, by the files' statistics, few pages of them. Self pairs hold the words' own counts.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quarry.collection import Collection
from quarry.operators.counts import pair_counts, prune_pairs, unigram_counts
from quarry.sources.scratch import staged

BUCKETS = 64
SCHEMA = "w string, v string, cnt bigint, by_rating array<bigint>, bucket int"


def bucket_of(word, buckets: int):
    return F.pmod(F.xxhash64(word), F.lit(buckets)).cast("int")


@dataclass(frozen=True, eq=False)
class PairIndex:
    """rows (w, v, cnt, by_rating[, bucket]) both ways round with self pairs; totals as Collection.totals."""

    rows: DataFrame
    totals: list[int]
    domain: tuple[float, ...] | None = None
    buckets: int | None = None

    @classmethod
    def of(cls, pairs: DataFrame, totals: list[int], domain: tuple[float, ...] | None = None) -> PairIndex:
        """From count rows (wi, wj, cnt, by_rating)."""
        there = pairs.select(F.col("wi").alias("w"), F.col("wj").alias("v"), "cnt", "by_rating")
        back = pairs.where("wi <> wj").select(F.col("wj").alias("w"), F.col("wi").alias("v"), "cnt", "by_rating")
        return cls(there.unionByName(back), totals, domain)

    def kept(self) -> PairIndex:
        """The same index, computed once and kept in the shared folder for the steps to come."""
        return PairIndex(staged(self.rows, "index"), self.totals, self.domain, self.buckets)

    def of_words(self, words: list[str]) -> DataFrame:
        """Rows of some words; on a stored index only their folders are read."""
        if self.buckets is not None:
            spark = self.rows.sparkSession
            # one row, so that the folders to read are known when the scan is planned
            numbers = spark.range(1).select(*(bucket_of(F.lit(w), self.buckets).alias(f"b{i}") for i, w in enumerate(words))).first()
            return self.rows.where(F.col("bucket").isin(*{int(x) for x in numbers}) & F.col("w").isin(*words)).drop("bucket")
        return self.rows.where(F.col("w").isin(*words))

    def write(self, path: str, buckets: int = BUCKETS) -> None:
        rows = self.rows.drop("bucket").withColumn("bucket", bucket_of(F.col("w"), buckets))
        rows.repartition(F.col("bucket"), bucket_of(F.col("v"), 8)).sortWithinPartitions("bucket", "w", "v").write.mode("overwrite").partitionBy("bucket").parquet(f"{path}/rows")
        spark = rows.sparkSession
        facts = spark.range(1).select(F.lit(buckets).alias("buckets"), F.array(*map(F.lit, self.totals)).cast("array<bigint>").alias("totals"), F.array(*map(F.lit, self.domain or ())).cast("array<double>").alias("domain"))
        facts.coalesce(1).write.mode("overwrite").json(f"{path}/facts")

    @classmethod
    def read(cls, spark: SparkSession, path: str) -> PairIndex:
        facts = spark.read.schema("buckets int, totals array<bigint>, domain array<double>").json(f"{path}/facts").first()
        return cls(spark.read.schema(SCHEMA).parquet(f"{path}/rows"), list(facts["totals"]), tuple(facts["domain"]) or None, facts["buckets"])

    def stats(self) -> DataFrame:
        """(pairs, words): stored pairs of different words, once each, and words."""
        return self.rows.agg(F.count_if(F.col("w") < F.col("v")).alias("pairs"), F.count_if(F.col("w") == F.col("v")).alias("words"))


def file_bytes(spark: SparkSession, path: str) -> DataFrame:
    """(files, bytes) of a stored index; contents are not read."""
    files = spark.read.format("binaryFile").option("recursiveFileLookup", "true").option("pathGlobFilter", "*.parquet").load(f"{path}/rows")
    return files.select("length").agg(F.count("*").alias("files"), F.sum("length").alias("bytes"))


def build(coll: Collection, vocab: DataFrame, ratio: float | None = 0.05, min_count: int = 0, unigrams: DataFrame | None = None) -> PairIndex:
    """Index over a vocabulary, thinned by the ratio rule (none: all pairs). unigrams: the collection's, if they are known."""
    ones = unigram_counts(coll) if unigrams is None else unigrams
    pairs = pair_counts(coll, vocab, early_ratio=ratio, unigrams=ones)
    if ratio is not None or min_count:
        pairs = prune_pairs(pairs, ones, ratio or 0.0, min_count)
    return PairIndex.of(pairs, coll.totals, coll.domain)


def around(coll: Collection, vocab: DataFrame, query: list[str], ratio: float | None = 0.05, min_count: int = 0) -> PairIndex:
    """The part of the index that a query can touch, made from the collection without the rest: the query's neighbours under
    the rule are found in the units that hold a query word, and pairs are counted among them and the query only."""
    ones = unigram_counts(coll)
    vocab = vocab.unionByName(ones.where(F.col("word").isin(*query)).select("word", F.col("cnt").alias("df"))).distinct()
    asked = F.array(*map(F.lit, query))
    held = coll.sets.where(F.arrays_overlap("words", asked)).select(F.explode(F.array_intersect("words", asked)).alias("q"), "words")
    near = held.select("q", F.explode("words").alias("word")).groupBy("q", "word").agg(F.count("*").alias("both"))
    sizes = vocab.select(F.col("word").alias("q"), F.col("df").alias("df_q"))
    near = near.join(F.broadcast(sizes.where(F.col("q").isin(*query))), "q").join(vocab, "word")
    if ratio is not None:
        near = near.where((F.col("both") > ratio * F.col("df_q")) & (F.col("both") > ratio * F.col("df")))
    near = near.where((F.col("both") >= min_count) | (F.col("q") == F.col("word"))).groupBy("word").agg(F.first("df").alias("df"), F.count("*").alias("met")).where((F.col("met") == len(query)) | F.col("word").isin(*query))
    near = near.select("word", "df")
    pairs = pair_counts(coll, near, early_ratio=ratio, unigrams=ones)
    if ratio is not None or min_count:
        pairs = prune_pairs(pairs, ones, ratio or 0.0, min_count)
    return PairIndex.of(pairs, coll.totals, coll.domain)
