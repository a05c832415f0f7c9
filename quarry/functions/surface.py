"""The methods in SQL: functions, user-defined functions and a table function, for sessions that prefer SQL."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from quarry.operators.solve import estimate_batch


@F.pandas_udf(T.DoubleType())
def maxent_count(total: pd.Series, singles: pd.Series, pairs: pd.Series) -> pd.Series:
    """Estimated count of all words from the total, an array of single counts and an array of pair counts (null: null)."""
    out = pd.Series(np.nan, index=total.index)
    for size in {len(s) for s in singles if s is not None}:
        rows = [i for i, s in singles.items() if s is not None and len(s) == size and pairs[i] is not None]
        for n in {float(total[i]) for i in rows}:
            mine = [i for i in rows if float(total[i]) == n]
            out[mine] = estimate_batch(n, np.array([singles[i] for i in mine], float), np.array([pairs[i] for i in mine], float))[0]
    return out


@F.udtf(returnType=T.StructType([T.StructField("rank", T.IntegerType()), T.StructField("item", T.StringType()), T.StructField("score", T.DoubleType())]))
class BestOf:
    """best_of(items, scores, k): the k best items of two parallel arrays."""

    def eval(self, items: list, values: list, k: int):
        ranked = sorted(zip(items or (), values or (), strict=False), key=lambda x: (-x[1], x[0]))[:k]
        for rank, (item, value) in enumerate(ranked, 1):
            yield rank, item, float(value)


@F.pandas_udf(T.ArrayType(T.StringType()))
def best_three(items: pd.Series, values: pd.Series) -> list:
    """Aggregate: the three items of a group with the largest values (ties: by name)."""
    return [item for _, item in sorted(zip(-values, items, strict=True))[:3]]


@F.udtf(returnType="query string, rank int, words string, score double")
class ExpandQuery:
    """expand_query(TABLE(proposals) PARTITION BY query): the five best of each query's rows (query, words, score)."""

    def __init__(self):
        self.best: list[tuple[float, str, str]] = []

    def eval(self, row):
        self.best.append((-row["score"], row["words"], row["query"]))
        if len(self.best) > 50:  # a query's rows stream through; few are held
            self.best = sorted(self.best)[:5]

    def terminate(self):
        for rank, (low, words, query) in enumerate(sorted(self.best)[:5], 1):
            yield query, rank, words, -low


def register(spark: SparkSession, tables: dict[str, DataFrame] | None = None) -> None:
    """SQL functions surprise, avg_rating, var_rating, maxent_count, best_three and table functions best_of, expand_query;
    temporary views of tables."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION surprise(c DOUBLE, singles ARRAY<BIGINT>, n DOUBLE) RETURNS DOUBLE RETURN aggregate(singles, c / n, (t, x) -> t * n / x)")
    total = "aggregate(counts, 0D, (t, x) -> t + x)"
    mean = f"aggregate(zip_with(counts, ratings, (c, s) -> c * s), 0D, (t, x) -> t + x) / nullif({total}, 0D)"
    square = f"aggregate(zip_with(counts, ratings, (c, s) -> c * s * s), 0D, (t, x) -> t + x) / nullif({total}, 0D)"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION avg_rating(counts ARRAY<DOUBLE>, ratings ARRAY<DOUBLE>) RETURNS DOUBLE RETURN {mean}")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION var_rating(counts ARRAY<DOUBLE>, ratings ARRAY<DOUBLE>) RETURNS DOUBLE RETURN greatest({square} - ({mean}) * ({mean}), 0D)")
    spark.udf.register("maxent_count", maxent_count)
    spark.udf.register("best_three", best_three)
    spark.udtf.register("best_of", BestOf)
    spark.udtf.register("expand_query", ExpandQuery)
    for name, rows in (tables or {}).items():
        rows.createOrReplaceTempView(name)


__all__ = ["BestOf", "ExpandQuery", "best_three", "maxent_count", "register"]
