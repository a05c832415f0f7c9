"""Low-order counts: words, pairs and larger sets, for the whole collection and for each rating.

A count row is (word | wi, wj | words, cnt, by_rating): by_rating has one count for each rating of the domain, in its order, and
is empty for an unrated collection. Pairs have wi <= wj; wi = wj holds the word's own count. Zero counts have no row.
"""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from quarry.collection import Collection

#: Rows of a vocabulary up to which it is broadcast; more are joined by a shuffle.
BROADCAST_WORDS = 1_000_000
#: Words of a vocabulary up to which a unit's own array is filtered in its row, without rows for its words and their regrouping.
ROW_WORDS = 2_000


def _vector(coll: Collection) -> Column:
    return F.array(*(F.col(f"s{i}") for i in range(len(coll.domain or ())))).cast("array<bigint>").alias("by_rating")


def unigram_counts(coll: Collection) -> DataFrame:
    """(word, cnt, by_rating)."""
    return coll.postings().groupBy("word").agg(*coll.counts()).select("word", "cnt", _vector(coll))


def vocabulary(unigrams: DataFrame, n: int, min_df: int = 1, min_df_ratio: float = 0.0, max_df_ratio: float = 1.0, min_len: int = 1, stopwords: DataFrame | None = None, dictionary: DataFrame | None = None, max_words: int | None = None) -> DataFrame:
    """(word, df): words whose document count lies in a band, without stop words, or only those of a dictionary; of too many
    the most frequent stay."""
    out = unigrams.where((F.col("cnt") >= max(float(min_df), min_df_ratio * n)) & (F.col("cnt") <= max_df_ratio * n) & (F.length("word") >= min_len)).select("word", F.col("cnt").alias("df"))
    if stopwords is not None:
        out = out.join(stopwords.select("word"), "word", "left_anti")
    if dictionary is not None:
        out = out.join(dictionary.select("word"), "word", "left_semi")
    if max_words is not None:
        out = out.orderBy(F.col("df").desc(), "word").limit(max_words)
    return out


def restricted(coll: Collection, vocab: DataFrame, most: int | None = None) -> DataFrame:
    """(unit_id, rating, terms array<struct<word, df>>) with only the vocabulary's words, sorted by word. A small
    vocabulary goes to the rows, a larger one is joined: by a broadcast if a count finds it bounded, else both sides are shuffled."""
    size = vocab.limit(BROADCAST_WORDS + 1).count()
    if size <= ROW_WORDS:
        book = vocab.agg(F.collect_list("word").alias("known"), F.map_from_arrays(F.collect_list("word"), F.collect_list("df")).alias("dfs"))
        rows = coll.sets.crossJoin(F.broadcast(book))  # one row of at most ROW_WORDS words
        grouped = rows.select("unit_id", "rating", F.transform(F.array_intersect("words", "known"), lambda w: F.struct(w.alias("word"), F.element_at("dfs", w).alias("df"))).alias("terms")).where(F.size("terms") > 0)
    else:
        kept = coll.postings().join(F.broadcast(vocab) if size <= BROADCAST_WORDS else vocab, "word")
        grouped = kept.groupBy("unit_id").agg(F.first("rating").alias("rating"), F.collect_list(F.struct("word", "df")).alias("terms"))
    if most is not None:  # an option of the caller: the rarest words of very large units
        grouped = grouped.withColumn("terms", F.slice(F.array_sort("terms", lambda a, b: F.when(a.df < b.df, -1).when(a.df > b.df, 1).when(a.word < b.word, -1).otherwise(1)), 1, most))
    return grouped.withColumn("terms", F.array_sort("terms"))


def _pairs_of(rows: DataFrame, early_ratio: float | None) -> DataFrame:
    """A row for each pair of a unit's terms. Each unit is first cut into one row per left word, so no unit's pairs are ever
    held together."""
    left = rows.select("rating", "terms", F.posexplode("terms").alias("at", "a"))
    rest = F.slice("terms", F.col("at") + 2, F.size("terms"))
    if early_ratio is not None:  # c_ij is at most the smaller count, so a kept pair has counts within the ratio
        rest = F.filter(rest, lambda b: (b.df > early_ratio * F.col("a.df")) & (F.col("a.df") > early_ratio * b.df))
    return left.select("rating", F.col("a.word").alias("wi"), F.explode(rest).alias("b")).select("rating", "wi", F.col("b.word").alias("wj"))


def pair_counts(coll: Collection, vocab: DataFrame, early_ratio: float | None = None, most: int | None = None, self_pairs: bool = True, unigrams: DataFrame | None = None) -> DataFrame:
    """(wi, wj, cnt, by_rating) over the vocabulary. unigrams: the collection's, if they are known. early_ratio drops pairs that a later prune_pairs with that ratio must drop,
    before they are shuffled."""
    pairs = _pairs_of(restricted(coll, vocab, most), early_ratio).groupBy("wi", "wj").agg(*coll.counts()).select("wi", "wj", "cnt", _vector(coll))
    if not self_pairs:
        return pairs
    own = (unigram_counts(coll) if unigrams is None else unigrams).join(vocab.select("word"), "word", "left_semi").select(F.col("word").alias("wi"), F.col("word").alias("wj"), "cnt", "by_rating")
    return pairs.unionByName(own)


def pair_counts_by_join(coll: Collection, vocab: DataFrame) -> DataFrame:
    """The same counts without self pairs, by joining postings with themselves on the unit."""
    kept = coll.postings().join(vocab.select("word"), "word", "left_semi")
    left, right = kept.select("unit_id", "rating", F.col("word").alias("wi")), kept.select("unit_id", F.col("word").alias("wj"))
    return left.join(right, "unit_id").where("wi < wj").groupBy("wi", "wj").agg(*coll.counts()).select("wi", "wj", "cnt", _vector(coll))


def distinct_sets(coll: Collection, vocab: DataFrame) -> DataFrame:
    """(terms array<string>, cnt, s0...): the vocabulary's words of units, units that hold the same ones counted together."""
    rows = restricted(coll, vocab).select("rating", F.transform("terms", lambda t: t.word).alias("terms"))
    return rows.groupBy("terms").agg(*coll.counts())


def wordset_counts(coll: Collection, vocab: DataFrame, order: int, sets: DataFrame | None = None) -> DataFrame:
    """(words, cnt, by_rating) of all word-sets of one size that occur; for small vocabularies. sets: the collection's distinct
    sets, if they are known. Each of them is expanded once, however many units hold it."""
    held = coll.count_vector()
    rows = (distinct_sets(coll, vocab) if sets is None else sets).select(*held, "terms", F.array().cast("array<string>").alias("words"), F.lit(0).alias("at"))
    for _ in range(order):
        rest = F.transform(F.slice("terms", F.col("at") + 1, F.size("terms")), lambda t, i: F.struct(t.alias("word"), i.alias("i")))
        rows = rows.select(*held, "terms", "words", "at", F.explode(rest).alias("next"))
        rows = rows.select(*held, "terms", F.concat("words", F.array("next.word")).alias("words"), (F.col("at") + F.col("next.i") + 1).alias("at"))
    return rows.groupBy("words").agg(*(F.sum(c).alias(c) for c in held)).select("words", "cnt", _vector(coll))


def triples_with(coll: Collection, vocab: DataFrame, query: list[str]) -> DataFrame:
    """(words sorted, cnt, by_rating) of the vocabulary's sets of three words that hold a query word and occur. Only units with a
    query word are expanded, into pairs of their words beside each query word; a set comes from its first query word."""
    asked = F.array(*map(F.lit, dict.fromkeys(query)))
    held = replace(coll, sets=coll.sets.where(F.arrays_overlap("words", asked)))
    rows = restricted(held, vocab).select("rating", F.transform("terms", lambda t: t.word).alias("words"))
    rows = rows.select("rating", F.array_except("words", asked).alias("others"), F.array_intersect("words", asked).alias("holds"))
    rows = rows.select("rating", "others", "holds", F.posexplode("holds").alias("at", "first"))
    rows = rows.select("rating", "first", F.concat(F.slice("holds", F.col("at") + 2, F.size("holds")), "others").alias("rest"))
    rows = rows.select("rating", "first", "rest", F.posexplode("rest").alias("at", "a"))
    rows = rows.select("rating", "first", "a", F.explode(F.slice("rest", F.col("at") + 2, F.size("rest"))).alias("b"))
    return rows.groupBy("first", "a", "b").agg(*coll.counts()).select(F.array_sort(F.array("first", "a", "b")).alias("words"), "cnt", _vector(coll))


def correlations(pairs: DataFrame, unigrams: DataFrame) -> DataFrame:
    """Pairs of different words with the share of each word's documents that hold the other: ratio_i, ratio_j."""
    one = unigrams.select("word", F.col("cnt").alias("one"))
    out = pairs.where("wi <> wj").join(one.withColumnRenamed("one", "ci").withColumnRenamed("word", "wi"), "wi").join(one.withColumnRenamed("one", "cj").withColumnRenamed("word", "wj"), "wj")
    return out.withColumn("ratio_i", F.col("cnt") / F.col("ci")).withColumn("ratio_j", F.col("cnt") / F.col("cj"))


def prune_pairs(pairs: DataFrame, unigrams: DataFrame, ratio: float = 0.05, min_count: int = 0) -> DataFrame:
    """Pairs both of whose ratios exceed ``ratio`` and that occur min_count times; self pairs stay."""
    kept = correlations(pairs, unigrams).where((F.col("ratio_i") > ratio) & (F.col("ratio_j") > ratio) & (F.col("cnt") >= min_count))
    return kept.select(*pairs.columns).unionByName(pairs.where("wi = wj"))


def materialisation_cost(coll: Collection, orders: tuple[int, ...] = (2, 3, 4, 5)) -> DataFrame:
    """(r, tuples): word-sets that storing all sets of size r would generate, over all units; nothing is generated."""
    size = F.size("words").cast("double")

    def choose(r: int) -> Column:
        out = F.lit(1.0)
        for i in range(r):
            out = out * (size - i) / (i + 1)
        return F.greatest(F.round(out), F.lit(0.0))

    sums = coll.sets.agg(*(F.sum(choose(r)).alias(str(r)) for r in orders))
    return sums.select(F.explode(F.array(*(F.struct(F.lit(r).alias("r"), F.coalesce(str(r), F.lit(0.0)).alias("tuples")) for r in orders))).alias("x")).select("x.*")
