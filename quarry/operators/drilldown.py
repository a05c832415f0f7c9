"""Step by step narrowing: expand, choose a proposal, which is then the query, and look at the documents."""

from __future__ import annotations

from pyspark.sql import DataFrame

from quarry.collection import Collection
from quarry.operators.exact import match
from quarry.operators.index import PairIndex
from quarry.operators.rankers import expand


class Drilldown:
    """Keeps the queries only; every step is planned afresh on the index and the collection."""

    def __init__(self, coll: Collection, index: PairIndex, query: list[str]):
        self.coll, self.index = coll, index
        self.path: list[tuple[str, ...]] = [tuple(query)]
        self._shown: list[tuple[str, ...]] = []

    @property
    def query(self) -> list[str]:
        return list(self.path[-1])

    def expand(self, measure: str = "surprise", k: int = 10, r: int | None = None, **options) -> DataFrame:
        rows = expand(self.index, self.query, measure, k, r=r, **options)
        self._shown = [tuple(row["words"]) for row in rows.orderBy("rank").collect()]  # k rows
        return rows

    def drill(self, i: int) -> list[str]:
        """Take the i-th proposal (from 1) of the last expansion as the query."""
        if not 1 <= i <= len(self._shown):
            raise ValueError(f"there is no proposal {i}")
        self.path.append(self._shown[i - 1])
        self._shown = []
        return self.query

    def back(self) -> list[str]:
        if len(self.path) > 1:
            self.path.pop()
        self._shown = []
        return self.query

    def documents(self) -> DataFrame:
        return match(self.coll, self.query)
