"""Exact answers from the documents themselves: matching, scores of known sets, and expansion without any stored counts."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from quarry.collection import Collection
from quarry.functions import scores
from quarry.operators.counts import unigram_counts


def match(coll: Collection, query: list[str]) -> DataFrame:
    """Units that hold all query words."""
    wanted = list(dict.fromkeys(query))
    return coll.sets.where(F.forall(F.array(*map(F.lit, wanted)), lambda w: F.array_contains("words", w)))


def match_by_join(coll: Collection, query: list[str]) -> DataFrame:
    """The same units from postings: those with as many of the query's words as it has."""
    wanted = list(dict.fromkeys(query))
    return coll.postings().where(F.col("word").isin(*wanted)).groupBy("unit_id").agg(F.count_distinct("word").alias("met")).where(F.col("met") == len(wanted)).select("unit_id")


def top(rows: DataFrame, k: int, direction: str, by: str | None = None, decimals: int = 6) -> DataFrame:
    """The k best rows with their rank: by rounded score, then larger rounded support, then words; for each value of ``by``."""
    if k < 1:
        raise ValueError("k must be positive")
    score = scores.rounded(F.col("score"), decimals)
    order = [score.desc() if direction == "max" else score.asc(), scores.rounded(F.col("est"), decimals).desc(), F.col("words")]
    if by is None:
        best = rows.orderBy(*order).limit(k)
        return best.withColumn("rank", F.row_number().over(Window.orderBy(*order)))  # k rows
    return rows.withColumn("rank", F.row_number().over(Window.partitionBy(by).orderBy(*order))).where(F.col("rank") <= k)


def score_columns(measure: str, counts: list[Column], singles: Column, n: int, domain: tuple[float, ...] | None) -> Column:
    if measure == "surprise":
        return scores.surprise(counts[0], singles, n)
    return (scores.average if measure == "avg" else scores.variance)(counts, domain)


def expansion_counts(coll: Collection, vocab: DataFrame, query: list[str], r: int | None = None) -> DataFrame:
    """(words, cnt, by_rating) of all word-sets of size r that hold the query and occur, counted in its matching units."""
    query = list(dict.fromkeys(query))
    r = len(query) + 1 if r is None else r
    if r <= len(query):
        raise ValueError("r must exceed the number of query words")
    held = match(coll, query).select("unit_id", "rating", F.explode(F.array_except("words", F.array(*map(F.lit, query)))).alias("word"))
    held = held.join(vocab.select("word"), "word", "left_semi")
    rows = held.select("unit_id", "rating", F.array("word").alias("added"), F.col("word").alias("last"))
    for _ in range(r - len(query) - 1):
        more = held.select("unit_id", F.col("word").alias("next"))
        rows = rows.join(more, "unit_id").where("next > last").select("unit_id", "rating", F.concat("added", F.array("next")).alias("added"), F.col("next").alias("last"))
    vector = F.array(*(F.col(c) for c in coll.count_vector()[1:])).cast("array<bigint>")
    grouped = rows.groupBy("added").agg(*coll.counts())
    return grouped.select(F.concat(F.array(*map(F.lit, query)), "added").alias("words"), "cnt", vector.alias("by_rating"))


def rank_exact(coll: Collection, vocab: DataFrame, query: list[str], measure: str, k: int = 10, direction: str | None = None, r: int | None = None, min_support: float = 0.0) -> DataFrame:
    """(rank, words, added, score, est) by true counts; est is the true number of documents."""
    direction = direction or scores.MEASURES[measure][0]
    scores.check(measure, direction)
    query = list(dict.fromkeys(query))
    sets = expansion_counts(coll, vocab, query, r).where(F.col("cnt") >= min_support)
    if measure == "surprise":
        ones = unigram_counts(coll).select("word", F.col("cnt").alias("one"))
        fixed = {row["word"]: row["one"] for row in ones.where(F.col("word").isin(*query)).collect()}  # a row for each query word
        if len(fixed) < len(query):
            sets = sets.where("false")
        size = (len(query) + 1 if r is None else r) - len(query)
        for i in range(size):
            sets = sets.join(ones.select(F.col("word").alias(f"w{i}"), F.col("one").alias(f"o{i}")), F.col("words")[len(query) + i] == F.col(f"w{i}"))
        singles = F.array(*(F.lit(fixed.get(q, 1)) for q in query), *(F.col(f"o{i}") for i in range(size)))
        counts = [F.col("cnt")]
    else:
        singles, counts = None, [F.col("by_rating")[i] for i in range(len(coll.domain))]
    scored = sets.withColumn("score", score_columns(measure, counts, singles, coll.n, coll.domain)).withColumn("est", F.col("cnt").cast("double")).where("score is not null")
    return with_added(top(scored, k, direction), query).select("rank", "words", "added", "score", "est")


def with_added(rows: DataFrame, query: list[str]) -> DataFrame:
    return rows.withColumn("added", F.slice("words", len(query) + 1, F.greatest(F.size("words") - len(query), F.lit(0))))
