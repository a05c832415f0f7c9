"""Keeping counts current: Structured Streaming over event and document feeds.

All functions take and give streaming DataFrames or start a query with trigger(availableNow) into a sink they are told; they
hold for any source with the same columns. Counts add up over units, so the index merges daily counts; pruning does not add
up, so it is done when the index is read.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from quarry.functions.text import word_set
from quarry.sources.adapters import event_items

EVENTS = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"
DOCUMENTS = "doc_id bigint, text string, lang string, source string, n_chars bigint"


def read_stream(spark: SparkSession, folder: str, schema: str, pattern: str | None = None, files_per_batch: int | None = None) -> DataFrame:
    reader = spark.readStream.schema(schema)
    if pattern:
        reader = reader.option("pathGlobFilter", pattern)
    if files_per_batch:
        reader = reader.option("maxFilesPerTrigger", files_per_batch)
    return reader.parquet(folder)


def read_table(spark: SparkSession, sf_dir: str, name: str, schema: str, files_per_batch: int | None = None) -> DataFrame:
    """A table as a stream, be it one Parquet file or a folder of them. A stream takes no path of one file, and a filter of names
    would have to match those of the files within a folder; a pattern that only the table's own path matches does for both."""
    return read_stream(spark, f"{sf_dir.rstrip('/')}/{name}.parque[t]", schema, files_per_batch=files_per_batch)


def run_to_end(stream: DataFrame, path: str, checkpoint: str, mode: str = "append") -> StreamingQuery:
    """Process what is there into Parquet files and stop; a second call with the same checkpoint takes only what is new."""
    query = stream.writeStream.format("parquet").outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start(path)
    query.awaitTermination()
    return query


def item_rows(events: DataFrame) -> DataFrame:
    return events.select("event_id", "ts", "user_id", F.explode(event_items()).alias("item"))


def day_counts(events: DataFrame, late: str = "1 day") -> DataFrame:
    """(day, item, n): events by item and day; a day comes out when its watermark has passed, later rows are dropped."""
    rows = item_rows(events).withWatermark("ts", late)
    return rows.groupBy(F.window("ts", "1 day"), "item").agg(F.count("*").alias("n")).select(F.col("window.start").alias("day"), "item", "n")


def sliding_counts(events: DataFrame, width: str = "7 days", step: str = "1 day", late: str = "1 day") -> DataFrame:
    rows = events.withWatermark("ts", late)
    return rows.groupBy(F.window("ts", width, step), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("since"), "event_type", "n")


def session_units(events: DataFrame, gap: str = "30 minutes", late: str = "1 day") -> DataFrame:
    """(user_id, since, until, n, words): a user's sessions with the set of their items."""
    rows = events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("s"))
    return rows.agg(F.count("*").alias("n"), F.array_sort(F.collect_set("event_type")).alias("words")).select("user_id", F.col("s.start").alias("since"), F.col("s.end").alias("until"), "n", "words")


def without_repeats(events: DataFrame, late: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def known_words(documents: DataFrame, vocab: DataFrame) -> DataFrame:
    """(doc_id, word): a stream of documents joined with a static vocabulary."""
    return documents.select("doc_id", F.explode(word_set(F.col("text"))).alias("word")).join(vocab.select("word"), "word")


def followed(events: DataFrame, first: str, second: str, within: str = "1 hour", late: str = "1 day") -> DataFrame:
    """(user_id, first_id, second_id): a first event and a second one of the same user within a stretch of time."""
    a = events.where(F.col("event_type") == first).select(F.col("user_id").alias("ua"), F.col("event_id").alias("first_id"), F.col("ts").alias("ta")).withWatermark("ta", late)
    b = events.where(F.col("event_type") == second).select(F.col("user_id").alias("ub"), F.col("event_id").alias("second_id"), F.col("ts").alias("tb")).withWatermark("tb", late)
    return a.join(b, F.expr(f"ua = ub and tb >= ta and tb <= ta + interval {within}")).select(F.col("ua").alias("user_id"), "first_id", "second_id")


def merge_index(documents: DataFrame, vocab: DataFrame, path: str, checkpoint: str) -> StreamingQuery:
    """Pair counts of each micro-batch go to a folder of its own number; a batch that is run again overwrites its folder, so
    nothing counts twice."""
    from quarry.operators.counts import pair_counts
    from quarry.sources.adapters import from_texts

    def add(batch: DataFrame, number: int) -> None:
        pairs = pair_counts(from_texts(batch.select("doc_id", "text")), vocab)
        pairs.write.mode("overwrite").parquet(f"{path}/batch={number}")

    query = documents.writeStream.foreachBatch(add).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return query


def compacted(spark: SparkSession, path: str) -> DataFrame:
    """(wi, wj, cnt): the batches' counts added up."""
    rows = spark.read.schema("wi string, wj string, cnt bigint, by_rating array<bigint>, batch int").parquet(path)
    return rows.groupBy("wi", "wj").agg(F.sum("cnt").alias("cnt"))


def running_sums(deltas: DataFrame) -> DataFrame:
    """deltas (key, item, n) to (key, item, n): the sum so far of each item of a key, emitted anew whenever it has new rows.
    State is one number for each item, each under a key of its own, so a key with very many items is spread over tasks."""

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        total = (state.get[0] if state.exists else 0) + sum(int(batch["n"].sum()) for batch in batches)
        state.update((total,))
        yield pd.DataFrame({"key": [key[0]], "item": [key[1]], "n": [total]})

    return deltas.groupBy("key", "item").applyInPandasWithState(update, "key string, item string, n bigint", "total bigint", "update", GroupStateTimeout.NoTimeout)


def keep_sums(sums: DataFrame, path: str, checkpoint: str) -> StreamingQuery:
    """Write the sums of each micro-batch to a folder of its own number; a batch that is run again overwrites its folder."""
    add = lambda batch, number: batch.write.mode("overwrite").parquet(f"{path}/batch={number}")
    query = sums.writeStream.outputMode("update").foreachBatch(add).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return query


def top_sums(spark: SparkSession, path: str, k: int = 10) -> DataFrame:
    """(key, item, n, rank): the k items of each key with the largest sums, from the latest of each item."""
    latest = spark.read.schema("key string, item string, n bigint, batch int").parquet(path).groupBy("key", "item").agg(F.max_by("n", "batch").alias("n"))
    place = F.row_number().over(Window.partitionBy("key").orderBy(F.col("n").desc(), "item"))
    return latest.withColumn("rank", place).where(F.col("rank") <= k)


def running_top(deltas: DataFrame, k: int = 10) -> DataFrame:
    """deltas (key, item, n) to (key, item, n, rank): for each key the k items with the largest sums so far, emitted anew
    whenever it has new rows. State is one number for each item of a key, held together; for keys with very many items take
    ``running_sums`` and ``top_sums``."""

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        sums = dict(zip(*state.get, strict=True)) if state.exists else {}
        for batch in batches:
            for item, n in zip(batch["item"], batch["n"], strict=True):
                sums[item] = sums.get(item, 0) + int(n)
        state.update((list(sums), list(sums.values())))
        best = sorted(sums.items(), key=lambda x: (-x[1], x[0]))[:k]
        yield pd.DataFrame({"key": [key[0]] * len(best), "item": [i for i, _ in best], "n": [n for _, n in best], "rank": range(1, len(best) + 1)})

    return deltas.groupBy("key").applyInPandasWithState(update, "key string, item string, n bigint, rank int", "items array<string>, sums array<bigint>", "update", GroupStateTimeout.NoTimeout)
