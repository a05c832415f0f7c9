"""Candidate word-sets: a query chained with stored pairs, each set once, with its single and pair counts.

A candidate row is (words, c1, c2): words has the query's words in their order and then the added ones, sorted; c1 and c2 hold
a count vector [count, count of each rating...] for each word and, in lexicographic order of positions, for each pair.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quarry.operators.index import PairIndex

#: Neighbours up to which they are broadcast to the scans that extend candidates.
BROADCAST_NEIGHBOURS = 200_000


def _vector():
    return F.concat(F.array("cnt"), F.coalesce("by_rating", F.array().cast("array<bigint>")))


def neighbours(index: PairIndex, query: list[str]) -> DataFrame:
    """(word, with_query): words stored with every query word; with_query has a count vector for each query word in order."""
    met = index.of_words(query).where(~F.col("v").isin(*query)).select("w", F.col("v").alias("word"), _vector().alias("cv"))
    grouped = met.groupBy("word").agg(*(F.max(F.when(F.col("w") == q, F.col("cv"))).alias(f"q{i}") for i, q in enumerate(query)))
    return grouped.where(" and ".join(f"q{i} is not null" for i in range(len(query)))).select("word", F.array(*(f"q{i}" for i in range(len(query)))).alias("with_query"))


def query_counts(index: PairIndex, query: list[str]) -> tuple[list[list[int]], dict[tuple[int, int], list[int]]] | None:
    """Count vectors of the query's words and pairs (at most a few rows); None if a word is unknown. A pair that is not stored
    counts 0."""
    rows = index.of_words(query).where(F.col("v").isin(*query)).select("w", "v", _vector().alias("cv")).collect()  # at most l * l rows
    known = {(row["w"], row["v"]): list(row["cv"]) for row in rows}
    if any((q, q) not in known for q in query):
        return None
    zero = [0] * len(index.totals)
    return [known[q, q] for q in query], {(i, j): known.get((query[i], query[j]), zero) for i in range(len(query)) for j in range(i + 1, len(query))}


def candidates(index: PairIndex, query: list[str], r: int | None = None, linkage: str = "clique") -> DataFrame:
    """Word-sets of size r (by default one more than the query) that hold the query. "clique": every pair is stored; "chain":
    each added word is stored with an earlier one, and pairs without a row count 0 (for indexes that were not thinned)."""
    query = list(query)
    size = len(query)
    r = size + 1 if r is None else r
    if len(set(query)) != size or not query:
        raise ValueError("a query has one or more different words")
    if r <= size:
        raise ValueError("r must exceed the number of query words")
    if r > 6:
        raise ValueError("word-sets have at most 6 words")
    if linkage not in ("clique", "chain"):
        raise ValueError(f"unknown linkage {linkage}")
    spark = index.rows.sparkSession
    own = query_counts(index, query)
    if own is None:
        return spark.createDataFrame([], "words array<string>, c1 array<array<bigint>>, c2 array<array<bigint>>")
    singles, between = own
    cv = lambda v: F.array(*map(F.lit, v)).cast("array<bigint>")
    zero = cv([0] * len(index.totals))
    rows = index.rows.drop("bucket").select("w", "v", _vector().alias("cv"))
    self_rows = rows.where("w = v").select(F.col("w").alias("word"), F.col("cv").alias("own"))

    if linkage == "clique":
        near = neighbours(index, query)
        few = near.limit(BROADCAST_NEIGHBOURS + 1).count() <= BROADCAST_NEIGHBOURS
        hint = F.broadcast if few else (lambda d: d)
        near = near.join(self_rows, "word")
        out = near.select(F.array(F.struct("word", "own", "with_query")).alias("added"), F.array().cast("array<array<bigint>>").alias("pairs"))
        if r > size + 1:
            links = rows.where("w < v")
            for side in ("w", "v"):
                links = links.join(hint(near.select(F.col("word").alias(side))), side, "left_semi")
            new = near.select(F.col("word").alias("v"), F.struct("word", "own", "with_query").alias("new"))
            for k in range(1, r - size):
                last = out.withColumn("w", F.element_at("added", -1).getField("word"))
                step = last.join(links.select("w", "v", "cv"), "w").withColumn("fresh", F.array("cv")).drop("cv")
                for j in range(k - 2, -1, -1):  # the new word must be stored with the earlier ones too
                    edge = links.select(F.col("w").alias("e"), "v", F.col("cv").alias("more"))
                    step = step.withColumn("e", F.col("added")[j].getField("word")).join(edge, ["e", "v"]).withColumn("fresh", F.concat(F.array("more"), F.col("fresh"))).drop("e", "more")
                out = step.join(hint(new), "v").select(F.concat("added", F.array("new")).alias("added"), F.concat("pairs", "fresh").alias("pairs"))
    else:
        if r > size + 2:
            raise ValueError("chains add one or two words")
        touch = index.of_words(query).where(~F.col("v").isin(*query)).select("w", F.col("v").alias("word"), _vector().alias("cv"))
        sides = [F.max(F.when(F.col("w") == q, F.col("cv"))).alias(f"q{i}") for i, q in enumerate(query)]
        near = touch.groupBy("word").agg(*sides).select("word", F.array(*(F.coalesce(f"q{i}", zero) for i in range(size))).alias("with_query")).join(self_rows, "word")
        if r == size + 1:
            out = near.select(F.array(F.struct("word", "own", "with_query")).alias("added"), F.array().cast("array<array<bigint>>").alias("pairs"))
        else:
            everyone = self_rows.where(~F.col("word").isin(*query)).join(near.select("word", "with_query"), "word", "left")
            everyone = everyone.select("word", F.struct("word", "own", F.coalesce("with_query", F.array(*[zero] * size)).alias("with_query")).alias("x"), F.col("with_query").isNotNull().alias("near"))
            a, b = everyone.select(F.col("word").alias("w"), F.col("x").alias("a"), F.col("near").alias("near_a")), everyone.select(F.col("word").alias("v"), F.col("x").alias("b"), F.col("near").alias("near_b"))
            stored = rows.where("w < v").join(a, "w").join(b, "v").where("near_a or near_b").select("a", "b", "cv")
            inner = a.where("near_a").join(b.where("near_b"), F.col("w") < F.col("v")).join(rows.select("w", "v"), ["w", "v"], "left_anti").select("a", "b", zero.alias("cv"))
            out = stored.unionByName(inner).select(F.array("a", "b").alias("added"), F.array("cv").alias("pairs"))

    extra = r - size
    at = lambda i: F.col("added")[i]
    c1 = [cv(v) for v in singles] + [at(i).getField("own") for i in range(extra)]
    pair_at = {}
    for k in range(1, extra):  # pairs lists, for the k-th added word, those with the 0th to (k-1)-th
        for j in range(k):
            pair_at[j, k] = F.col("pairs")[k * (k - 1) // 2 + j]
    c2 = []
    for i in range(r):
        for j in range(i + 1, r):
            if j < size:
                c2.append(cv(between[i, j]))
            elif i < size:
                c2.append(at(j - size).getField("with_query")[i])
            else:
                c2.append(pair_at[i - size, j - size])
    words = F.concat(F.array(*map(F.lit, query)), F.transform("added", lambda x: x.getField("word")))
    return out.select(words.alias("words"), F.array(*c1).alias("c1"), F.array(*c2).alias("c2"))
