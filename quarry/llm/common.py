"""Shared helpers of the training-text operators: table access, shared scratch folders, Arrow batches."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import re
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quarry.sources.scratch import scratch_root

#: Rows and bytes per Arrow batch handed to Python workers; texts may be long, so bytes bound them.
ARROW_ROWS, ARROW_BYTES = 10_000, 4 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One input table, read only through Spark so that any store it knows will do."""
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


_held: dict = {}


def only_cache(key, make: Callable[[], object]):
    """The process's one large cache: made when first asked for by key, kept between tasks, and let go when another operator
    asks for its own, so that a worker that serves many operators holds one memo at a time."""
    if key not in _held:
        if _held:
            _held.clear()
            _give_back()
        _held[key] = make()
    return _held[key]


def _give_back() -> None:
    """Hand memory that is no longer used back to the system, as far as the allocators can."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # only some C libraries have it
        ctypes.CDLL(None).malloc_trim(0)


def small_batches(spark: SparkSession) -> None:
    """Keep Arrow batches short: a batch of whole texts must fit a worker's memory."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(ARROW_ROWS))
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(ARROW_BYTES))


def staged(df: DataFrame, tag: str, **options: str) -> DataFrame:
    """Write df to the shared scratch folder and read it back: cuts lineage and survives lost executors."""
    return df.sparkSession.read.schema(df.schema).parquet(stage_path(df, tag, **options))


def stage_path(df: DataFrame, tag: str, **options: str) -> str:
    path = f"{scratch_root(df.sparkSession)}/{tag}-{uuid.uuid4().hex}"
    df.write.options(**options).parquet(path)
    return path


def text_column(name: str = "text"):
    """Null text counts as empty."""
    return F.coalesce(F.col(name), F.lit(""))


def map_batches(df: DataFrame, schema: str, make: Callable[[], Callable[[pa.RecordBatch], dict]]) -> DataFrame:
    """mapInArrow where make() runs once per task and its result turns a batch into named columns."""
    arrow = _arrow_schema(df.sparkSession, schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        step = make()
        for batch in batches:
            if batch.num_rows:
                out = step(batch)
                if out is not None:
                    yield pa.RecordBatch.from_arrays([as_array(out[f.name], f.type) for f in arrow], schema=arrow)

    return df.mapInArrow(run, schema)


def filter_rows(df: DataFrame, keep: Callable[[list[str]], object], text_col: str = "text") -> DataFrame:
    """Rows of df, with all columns, for which keep(texts) is true; null texts are given as empty."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                texts = [text or "" for text in batch.column(batch.schema.get_field_index(text_col)).to_pylist()]
                yield batch.filter(pa.array(list(map(bool, keep(texts)))))

    return df.mapInArrow(run, df.schema)


def change_text(df: DataFrame, change: Callable[[list[str]], list[str]], text_col: str = "text", length_col: str = "n_chars") -> DataFrame:
    """Rows of df with changed texts; a column of lengths, if there is one, follows. Null texts stay null."""
    kinds = dict(df.dtypes)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = batch.schema.get_field_index(text_col)
            texts = batch.column(at).to_pylist()
            new = [None if old is None else text for old, text in zip(texts, change([text or "" for text in texts]), strict=True)]
            batch = batch.set_column(at, batch.schema.field(at), pa.array(new, batch.schema.field(at).type))
            if length_col in kinds:
                at = batch.schema.get_field_index(length_col)
                batch = batch.set_column(at, batch.schema.field(at), pa.array([None if text is None else len(text) for text in new], batch.schema.field(at).type))
            yield batch

    return df.mapInArrow(run, df.schema)


def without(df: DataFrame, dropped: DataFrame, key: str = "doc_id", bound: int = 2_000_000) -> DataFrame:
    """Rows of df whose key is not among the dropped ones (rows with a null key stay). The ids are broadcast only if there
    are at most ``bound``; beyond that both sides are shuffled."""
    dropped = staged(dropped.select(F.col(key).cast("bigint").alias("_gone")).where("_gone is not null").distinct(), "dropped")
    few = dropped.count() <= bound
    return df.join(F.broadcast(dropped) if few else dropped, F.col(key).cast("bigint") == F.col("_gone"), "left_anti")


def int_lists(parts: list[np.ndarray]) -> pa.ListArray:
    """Arrays of numbers as one column of lists of 32-bit integers."""
    ends = np.cumsum([0, *map(len, parts)]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([np.zeros(0, np.uint32), *parts]).astype(np.int32)))


def as_array(values, kind: pa.DataType) -> pa.Array:
    if isinstance(values, pa.Array):
        return values if values.type == kind else values.cast(kind)
    return pa.array(values, kind)


_KINDS = {"bigint": pa.int64(), "long": pa.int64(), "int": pa.int32(), "string": pa.string(), "double": pa.float64(), "float": pa.float32(), "boolean": pa.bool_(), "binary": pa.binary()}


def _arrow_schema(spark: SparkSession, schema: str) -> pa.Schema:
    """Arrow schema of a flat DDL string; array<x> of the flat kinds is understood."""

    def kind(name: str) -> pa.DataType:
        inner = re.fullmatch(r"array<(\w+)>", name)
        return pa.list_(_KINDS[inner[1]]) if inner else _KINDS[name]

    return pa.schema([pa.field(n, kind(k)) for n, k in (part.split() for part in schema.split(","))])
