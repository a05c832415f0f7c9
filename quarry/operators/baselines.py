"""What the methods are compared with: storing everything, storing nothing, independent words, and facet counts."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from quarry.collection import Collection
from quarry.functions import scores
from quarry.operators.counts import distinct_sets, materialisation_cost, wordset_counts
from quarry.operators.exact import rank_exact, top, with_added
from quarry.sources.scratch import staged


def materialise_all(coll: Collection, vocab: DataFrame, r_max: int, limit: float | None = None) -> DataFrame:
    """(words, cnt, by_rating) of all word-sets up to r_max. With a limit, refuses when more tuples would be generated."""
    orders = tuple(range(1, r_max + 1))
    if limit is not None:
        restricted = Collection(coll.postings().join(vocab.select("word"), "word", "left_semi").groupBy("unit_id").agg(F.collect_list("word").alias("words"), F.first("rating").alias("rating")), coll.domain)
        tuples = sum(row["tuples"] for row in materialisation_cost(restricted, orders).collect())  # r_max rows
        if tuples > limit:
            raise ValueError(f"{tuples:.4g} tuples would be generated; the limit is {limit:.4g}")
    sets = staged(distinct_sets(coll, vocab), "sets")  # read once for each size
    out = wordset_counts(coll, vocab, 1, sets)
    for r in orders[1:]:
        out = out.unionByName(wordset_counts(coll, vocab, r, sets))
    return out


def expand_on_the_fly(coll: Collection, vocab: DataFrame, query: list[str], r: int | None = None, measure: str = "surprise", k: int = 10, direction: str | None = None, min_support: float = 0.0) -> DataFrame:
    """Expansion without stored counts: exact, at the cost of reading the matching units' words."""
    return rank_exact(coll, vocab, query, measure, k, direction, r, min_support)


def expand_from_sets(stored: DataFrame, totals: list[int], query: list[str], r: int, k: int = 10, domain=None, measure: str = "surprise", direction: str | None = None) -> DataFrame:
    """Expansion from fully materialised sets (words, cnt, by_rating): a look-up and a sort."""
    direction = direction or scores.MEASURES[measure][0]
    holds = F.forall(F.array(*map(F.lit, query)), lambda q: F.array_contains("words", q))
    sets = stored.where((F.size("words") == r) & holds).withColumn("added", F.array_except("words", F.array(*map(F.lit, query))))
    ones = stored.where(F.size("words") == 1).select(F.col("words")[0].alias("w"), F.col("cnt").alias("one"))
    for i in range(r):
        sets = sets.join(ones.select(F.col("w").alias(f"w{i}"), F.col("one").alias(f"o{i}")), F.col("words")[i] == F.col(f"w{i}"))
    singles = F.array(*(F.col(f"o{i}") for i in range(r)))
    if measure == "surprise":
        score = scores.surprise(F.col("cnt"), singles, totals[0])
    else:
        score = (scores.average if measure == "avg" else scores.variance)([F.col("by_rating")[i] for i in range(len(domain))], domain)
    named = sets.select(F.concat(F.array(*map(F.lit, query)), "added").alias("words"), score.alias("score"), F.col("cnt").cast("double").alias("est"))
    return with_added(top(named, k, direction), query).select("rank", "words", "added", "score", "est")


def rank_independent(cands: DataFrame, totals: list[int], query: list[str], k: int = 10) -> DataFrame:
    """Candidates by the count that independent words would have; a yardstick for estimates."""
    count = scores.independent(F.transform("c1", lambda v: v[0]), totals[0])
    rows = cands.select("words", count.alias("score"), count.alias("est"))
    return with_added(top(rows, k, "max"), query).select("rank", "words", "added", "score", "est")


def facet_counts(docs: DataFrame, facets: list[str], mode: str = "rollup", rating: Column | None = None) -> DataFrame:
    """Counts by every prefix (rollup) or every subset (cube) of the facets, with the rollup's level number, and the average and
    variance of a rating if one is given. This is drill-down by metadata, which needs no words."""
    if mode not in ("rollup", "cube"):
        raise ValueError(f"unknown mode {mode}")
    grouped = docs.rollup(*facets) if mode == "rollup" else docs.cube(*facets)
    aggs = [F.grouping_id().cast("bigint").alias("level"), F.count(F.lit(1)).alias("n")]
    if rating is not None:
        aggs += [F.avg(rating).alias("avg_rating"), F.var_pop(rating).alias("var_rating")]
    return grouped.agg(*aggs)
