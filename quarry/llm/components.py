"""Connected components of an edge table, by alternating large-star and small-star rounds.

Each round replaces edges by edges to the least neighbour: first of every larger neighbour of a node, then of every node and
its smaller neighbours. Both are a minimum per node (combined before the shuffle) and a join, so a node with very many
edges is no group that must be held anywhere. Rounds end when the edges are stars around the least node of each component.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quarry.llm import common


def least_members(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(id, component): the least node reachable, for every node of an edge. Nodes without edges are not listed."""
    now = common.staged(edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u <> v").distinct(), "edges")
    before = None
    while True:
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v")
        large = common.staged(large.distinct(), "large-star")
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v")).where("u <> v")
        now = common.staged(small.distinct(), "small-star")
        mark = tuple(now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        if mark == before:
            break
        before = mark
    roots = now.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct()
    return now.select(F.col("u").alias("id"), F.col("v").alias("component")).unionByName(roots)
