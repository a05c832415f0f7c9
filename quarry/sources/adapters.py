"""Collections from the tables at hand: texts, pages, dialogues, baskets, events and feature vectors; and ratings for them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from quarry.collection import Collection
from quarry.functions.text import WORD, html_text, units, word_set
from quarry.sources.tables import load


def _plain(rows: DataFrame) -> DataFrame:
    return rows.select("unit_id", "words", F.lit(None).cast("double").alias("rating"))


def from_texts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", unit="document", pattern: str = WORD, min_len: int = 1) -> Collection:
    return Collection(_plain(units(docs, id_col, text_col, unit, pattern, min_len)))


def from_documents(spark: SparkSession, sf_dir: str, unit="document", lang: str | None = None, min_len: int = 1) -> Collection:
    docs = load(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    return from_texts(docs if lang is None else docs.where(F.col("lang") == lang), unit=unit, min_len=min_len)


def from_pages(spark: SparkSession, sf_dir: str, min_len: int = 1) -> Collection:
    return from_texts(load(spark, sf_dir, "pages").select("page_id", html_text(F.col("html")).alias("text")), "page_id", min_len=min_len)


def from_conversations(spark: SparkSession, sf_dir: str, by: str = "conv", role: str | None = None, min_len: int = 1) -> Collection:
    """One unit for each conversation, or for each turn; optionally of one role only."""
    turns = load(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    if role is not None:
        turns = turns.where(F.col("role") == role)
    if by == "turn":
        return Collection(_plain(turns.select(F.struct("conv_id", "turn").alias("unit_id"), word_set(F.col("text"), min_len=min_len).alias("words"))))
    sets = turns.select("conv_id", F.explode_outer(word_set(F.col("text"), min_len=min_len)).alias("word")).groupBy("conv_id").agg(F.array_sort(F.collect_set("word")).alias("words"))
    return Collection(_plain(sets.withColumnRenamed("conv_id", "unit_id")))


def from_pairs(rows: DataFrame, unit: Column, item: Column, rating: Column | None = None, domain: tuple[float, ...] | None = None) -> Collection:
    """Any (unit, item) rows; a unit's rating is the least one of its rows."""
    named = rows.select(unit.alias("unit_id"), item.alias("item"), (F.lit(None) if rating is None else rating).cast("double").alias("rating"))
    sets = named.groupBy("unit_id").agg(F.array_sort(F.collect_set("item")).alias("words"), F.min("rating").alias("rating"))
    return Collection(sets if domain is None else sets.where(F.col("rating").isin(*map(float, domain))), None if domain is None else tuple(map(float, domain)))


def from_baskets(spark: SparkSession, sf_dir: str, item: str = "p_brand", rated: bool = True) -> Collection:
    """Orders as units, what they hold as words, the order's priority 1 to 5 as rating. item: p_brand, p_type or a word of p_name."""
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    part = load(spark, sf_dir, "part").select("p_partkey", (F.explode(F.split("p_name", " ")) if item == "p_name_word" else F.col(item)).alias("item"))
    rows = lines.join(part, F.col("l_partkey") == F.col("p_partkey"))
    if not rated:
        return from_pairs(rows, F.col("l_orderkey"), F.col("item"))
    priority = load(spark, sf_dir, "orders").select("o_orderkey", F.substring("o_orderpriority", 1, 1).cast("double").alias("priority"))
    return from_pairs(rows.join(priority, F.col("l_orderkey") == F.col("o_orderkey")), F.col("l_orderkey"), F.col("item"), F.col("priority"), (1, 2, 3, 4, 5))


def event_items() -> Column:
    """Items of an event: its type, and its type with the number that its properties give."""
    return F.array(F.col("event_type"), F.concat_ws("_", F.col("event_type"), F.get_json_object("props", "$.k")))


def from_events(events: DataFrame, unit: str = "1 day") -> Collection:
    """Users' days (or other stretches of time) as units."""
    rows = events.select(F.struct("user_id", F.window("ts", unit).getField("start").alias("since")).alias("unit"), F.explode(event_items()).alias("item"))
    return from_pairs(rows, F.col("unit"), F.col("item"))


def from_embeddings(spark: SparkSession, sf_dir: str, tau: float = 0.1, rated: bool = True) -> Collection:
    """Vectors as units, their dimensions above tau as words, the label 0 to 9 as rating."""
    rows = load(spark, sf_dir, "embeddings")
    named = F.transform(F.col("embedding"), lambda x, i: F.when(x > tau, F.format_string("d%02d", i)))
    sets = rows.select(F.col("vec_id").alias("unit_id"), F.array_sort(F.array_compact(named)).alias("words"), F.col("label").cast("double").alias("rating"))
    return Collection(sets, tuple(map(float, range(10)))) if rated else Collection(_plain(sets))


def rate_by_labels(labels: DataFrame) -> DataFrame:
    """(unit_id, rating): 1 + quality - toxic, so 0, 1 or 2."""
    return labels.select(F.col("doc_id").alias("unit_id"), (F.lit(1) + F.col("quality") - F.col("toxic")).cast("double").alias("rating"))


def rate_by_source(docs: DataFrame, b: int) -> DataFrame:
    """(unit_id, rating): the number in the source's name modulo b; all documents are rated."""
    return docs.select(F.col("doc_id").alias("unit_id"), F.pmod(F.substring("source", 4, 9).cast("int"), F.lit(b)).cast("double").alias("rating"))


def rate_by_lexicon(docs: DataFrame, positive: list[str], negative: list[str], id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(unit_id, rating) 0, 1 or 2: whether negative or positive words prevail in a text."""
    from quarry.functions.text import words

    found = words(F.col(text_col))
    score = F.size(F.filter(found, lambda w: w.isin(positive))) - F.size(F.filter(found, lambda w: w.isin(negative)))
    return docs.select(F.col(id_col).alias("unit_id"), (F.signum(score.cast("double")) + 1).alias("rating"))


def rate_by_cuts(rows: DataFrame, id_col: str, value: str, cuts: list[float]) -> DataFrame:
    """(unit_id, rating): how many of the cut points a value exceeds."""
    total = F.lit(0)
    for at in cuts:
        total = total + (F.col(value) > at).cast("int")
    return rows.select(F.col(id_col).alias("unit_id"), total.cast("double").alias("rating"))
