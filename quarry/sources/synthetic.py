"""Synthetic candidates: rows of count vectors for each rating, the same whatever the partitioning. ``vector_uniform`` and
``vector_correlated`` take their draws from a table of vectors, the others from a generator of random numbers.

A row is (cand_id, c, true_pn, rejected): c has, for each rating, the counts of the total, the words and the pairs, in the order
of the cell system; true_pn the generated share of the last cell (uniform generator only); rejected how many draws no
distribution satisfies were thrown away for this row.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from quarry.functions.scores import frechet_batch
from quarry.maxent.cells import cells
from quarry.maxent.ipf import ipf

SCHEMA = "cand_id bigint, c array<array<double>>, true_pn array<double>, rejected int"
#: Ranges of the ratio of a pair count to a word's count, by series (fixed values of the experiments).
SERIES = {"C0": (0.01, 0.99), "C1": (0.01, 0.25), "C2": (0.25, 0.50), "C3": (0.50, 0.75), "C4": (0.75, 0.99)}


class CandidateSource(DataSource):
    """Series U as a data source: spark.dataSource.register(CandidateSource), then format("synthetic_candidates") with the options
    n, r, b, seed and partitions. Rows are those of ``uniform``."""

    @classmethod
    def name(cls) -> str:
        return "synthetic_candidates"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> CandidateReader:
        return CandidateReader({key: int(self.options.get(key, default)) for key, default in (("n", 1000), ("r", 3), ("b", 1), ("seed", 42), ("partitions", 4))})


class CandidateReader(DataSourceReader):
    def __init__(self, options: dict[str, int]):
        self.options = options

    def partitions(self) -> list[InputPartition]:
        n, parts = self.options["n"], max(1, self.options["partitions"])
        return [InputPartition((n * i // parts, n * (i + 1) // parts)) for i in range(parts)]

    def read(self, partition: InputPartition):
        low, high = partition.value
        for i in range(low, high):
            yield (i, *uniform_row(i, self.options["r"], self.options["b"], self.options["seed"]))


def uniform_row(i: int, r: int, b: int = 1, seed: int = 42, value_range: tuple[float, float] = (0.0, 1.0), dist: str = "uniform", total: float = 1.0) -> tuple[list, list, int]:
    """(c, true_pn, rejected) of one row of series U."""
    system, (low, high), draw = cells(r), value_range, np.random.default_rng((seed, i))
    p = {"uniform": lambda: draw.uniform(low, high, (b, system.n)), "exp": lambda: draw.exponential(1, (b, system.n)), "zipf": lambda: draw.zipf(2.0, (b, system.n)).astype(float), "beta": lambda: draw.beta(0.5, 2.0, (b, system.n))}[dist]()
    p *= total / p.sum(1, keepdims=True)
    return (p @ system.A.T).tolist(), p[:, -1].tolist(), 0


def _generate(spark: SparkSession, n: int, one, partitions: int | None) -> DataFrame:
    return _rows_of(spark.range(0, n, 1, partitions or spark.sparkContext.defaultParallelism), one)


def _rows_of(ids: DataFrame, one) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [(i, *one(i)) for i in batch.column(0).to_pylist()]
            ids, c, pn, rejected = zip(*rows, strict=True) if rows else ((), (), (), ())
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(c, pa.list_(pa.list_(pa.float64()))), pa.array(pn, pa.list_(pa.float64())), pa.array(rejected, pa.int32())], names=["cand_id", "c", "true_pn", "rejected"])

    return ids.mapInArrow(run, SCHEMA)


def uniform_of(ids: DataFrame, r: int, b: int = 1, seed: int = 42) -> DataFrame:
    """Rows of series U for given ids (cand_id bigint)."""
    return _rows_of(ids, lambda i: uniform_row(i, r, b, seed))


def uniform(spark: SparkSession, n: int, r: int, b: int = 1, seed: int = 42, value_range: tuple[float, float] = (0.0, 1.0), dist: str = "uniform", total: float = 1.0, partitions: int | None = None) -> DataFrame:
    """Series U: cells drawn at random and normalised, counts summed from them. dist "exp", "zipf" or "beta" skews the cells."""
    def one(i: int):
        return uniform_row(i, r, b, seed, value_range, dist, total)

    return _generate(spark, n, one, partitions)


def correlated(spark: SparkSession, n: int, r: int, series: str | tuple[float, float], b: int = 1, seed: int = 42, pair_range: tuple[int, int] = (500, 1000), total: float = 1e6, partitions: int | None = None) -> DataFrame:
    """Series C0 to C4: pair counts uniform; a word's count is its largest pair count over a ratio drawn from the series' range.
    Draws that no distribution satisfies are drawn again, and counted."""
    low, high = SERIES[series] if isinstance(series, str) else series
    system, places = cells(r), [(i, j) for i in range(r) for j in range(i + 1, r)]

    def one(i: int):
        draw, out, rejected = np.random.default_rng((seed, i)), [], 0
        while len(out) < b:
            pairs = draw.integers(pair_range[0], pair_range[1] + 1, len(places)).astype(float)
            singles = np.array([max(c for c, pair in zip(pairs, places, strict=True) if w in pair) for w in range(r)]) / draw.uniform(low, high, r)
            lo, hi = frechet_batch(np.array([total]), singles[None], pairs[None])
            row = np.concatenate([[total], singles, pairs])
            good = _segment_ok(total, singles, pairs) if r == 3 else hi[0] >= lo[0] and ipf(row[None] / total, system, 1e-9, 300)[2][0] < 1e-4 * pairs.min() / total
            if good:
                out.append(row.tolist())
            else:
                rejected += 1
                if rejected >= 20_000:
                    raise ValueError("no feasible draw")
        return out, [], rejected

    return _generate(spark, n, one, partitions)


def vector_draws(vectors: DataFrame) -> DataFrame:
    """(cand_id, x array<double>): the sizes of a vector's values. Vectors with a null or without a value beside 0 give no row."""
    sizes = F.transform("embedding", lambda v: F.abs(v.cast("double")))
    rows = vectors.select(F.col("vec_id").cast("bigint").alias("cand_id"), sizes.alias("x"))
    return rows.where(F.forall("x", lambda v: v.isNotNull() & ~F.isnan(v)) & (F.aggregate("x", F.lit(0.0), lambda t, v: t + v) > 0))


def cell_shares(draws: pa.Array, n: int) -> tuple[np.ndarray, np.ndarray]:
    """(shares (B, n), which rows have them): the first n values of each row over their sum."""
    lists = [x[:n] for x in draws.to_pylist()]
    good = np.array([len(x) == n and sum(x) > 0 for x in lists], bool)
    p = np.array([x for x, ok in zip(lists, good, strict=True) if ok], float).reshape(-1, n)
    return p / p.sum(1, keepdims=True), good


def vector_uniform(vectors: DataFrame, r: int, total: float = 1.0) -> DataFrame:
    """Series U from vectors: a vector's first values are the cells of its row, normalised, and counts are summed from them."""
    system = cells(r)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            p, good = cell_shares(batch.column(1), system.n)
            c, p = p * total @ system.A.T, p * total
            ids = batch.column(0).filter(pa.array(good))
            yield pa.RecordBatch.from_arrays([ids, pa.array([[x] for x in c.tolist()], pa.list_(pa.list_(pa.float64()))), pa.array([[x] for x in p[:, -1]], pa.list_(pa.float64())), pa.array(np.zeros(len(p)), pa.int32())], names=["cand_id", "c", "true_pn", "rejected"])

    return vector_draws(vectors).mapInArrow(run, SCHEMA)


def vector_correlated(vectors: DataFrame, series: str, pair_range: tuple[int, int] = (500, 1000), total: float = 1e6) -> DataFrame:
    """Series C0 to C4 of three words from vectors: (cand_id, c, true_pn, rejected). Six values in turn are a draw, each by its
    fourth to ninth decimal: three pair counts, and three ratios of the series' range. A draw that no distribution satisfies is
    counted, and the next six values are taken; a vector all of whose draws are thrown away has an empty c."""
    low, high = SERIES[series]

    def one(x: list) -> tuple[list, list, int]:
        share = np.array(x) * 1e3 % 1.0
        for at in range(len(x) // 6):
            first, second = share[6 * at : 6 * at + 3], share[6 * at + 3 : 6 * at + 6]
            pairs = pair_range[0] + np.floor(first * (pair_range[1] - pair_range[0] + 1))
            singles = np.maximum(pairs[[0, 0, 1]], pairs[[1, 2, 2]]) / (low + (high - low) * second)
            if _segment_ok(total, singles, pairs):
                return [[total, *singles.tolist(), *pairs.tolist()]], [], at
        return [], [], len(x) // 6

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            c, pn, rejected = zip(*map(one, batch.column(1).to_pylist()), strict=True) if batch.num_rows else ((), (), ())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(list(c), pa.list_(pa.list_(pa.float64()))), pa.array(list(pn), pa.list_(pa.float64())), pa.array(list(rejected), pa.int32())], names=["cand_id", "c", "true_pn", "rejected"])

    return vector_draws(vectors).mapInArrow(run, SCHEMA)


def _segment_ok(total: float, singles: np.ndarray, pairs: np.ndarray) -> bool:
    from quarry.maxent.segment import segment

    lo, hi = segment(np.concatenate([[total], singles, pairs])[None])
    return bool(hi[0] > lo[0])


def as_candidates(rows: DataFrame, r: int, scale: float = 1.0) -> DataFrame:
    """Candidates (words, c1, c2) whose count vectors hold the ratings' counts after their sum; the one word is the row's id."""
    b = F.size("c")
    vector = lambda place: F.concat(F.array(F.aggregate(F.col("c"), F.lit(0.0), lambda t, x: t + x[place])), F.transform("c", lambda x: x[place]))
    name = F.array(F.lpad(F.col("cand_id").cast("string"), 9, "0"))
    pairs = r * (r - 1) // 2
    return rows.where(b > 0).select(name.alias("words"), F.array(*(vector(1 + i) for i in range(r))).alias("c1"), F.array(*(vector(1 + r + i) for i in range(pairs))).alias("c2"))
