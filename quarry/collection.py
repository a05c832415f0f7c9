"""What all methods work on: units with their set of words, some of them rated."""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import cached_property

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True, eq=False)
class Collection:
    """sets: (unit_id, words array<string> sorted and distinct, rating double or null). domain: the ratings, if rated.

    A unit without words counts towards the size. In a rated collection every unit has a rating of the domain.
    """

    sets: DataFrame
    domain: tuple[float, ...] | None = None

    @cached_property
    def totals(self) -> list[int]:
        """[units, units of the first rating, ...]; one row comes back."""
        row = self.sets.agg(*self.counts()).first()
        return [int(x) for x in row]

    @property
    def n(self) -> int:
        return self.totals[0]

    def counts(self, weight=None) -> list:
        """Aggregates [count, count of the first rating, ...] over rows of units or of their words."""
        rating = F.col("rating")
        return [F.count(F.lit(1)).alias("cnt"), *(F.count_if(rating == float(s)).alias(f"s{i}") for i, s in enumerate(self.domain or ()))]

    def count_vector(self) -> list[str]:
        return ["cnt", *(f"s{i}" for i in range(len(self.domain or ())))]

    def postings(self) -> DataFrame:
        """(unit_id, rating, word), each word once for a unit."""
        return self.sets.select("unit_id", "rating", F.explode("words").alias("word"))

    def rated(self, ratings: DataFrame, domain: tuple[float, ...]) -> Collection:
        """The units that ratings (unit_id, rating) rates within domain."""
        kept = ratings.where(F.col("rating").isin(*map(float, domain))).select("unit_id", F.col("rating").cast("double"))
        return replace(self, sets=self.sets.drop("rating").join(kept, "unit_id").select("unit_id", "words", "rating"), domain=tuple(map(float, domain)))
