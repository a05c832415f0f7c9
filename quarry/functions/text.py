"""Text to sets of words, in DataFrame expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WORD = r"\p{L}+"


def words(text: Column, pattern: str = WORD, min_len: int = 1) -> Column:
    """All words of a text in order, lower case; a null text has none."""
    found = F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit(pattern), F.lit(0))
    return F.filter(found, lambda w: F.length(w) >= min_len) if min_len > 1 else found


def word_set(text: Column, pattern: str = WORD, min_len: int = 1) -> Column:
    return F.array_sort(F.array_distinct(words(text, pattern, min_len)))


def html_text(html: Column) -> Column:
    """Text of a page: without scripts, styles, comments and tags, with the common entities decoded."""
    out = F.regexp_replace(html, r"(?is)<(script|style)[^>]*>.*?</\1>", " ")
    out = F.regexp_replace(F.regexp_replace(out, r"(?s)<!--.*?-->", " "), r"<[^>]*>", " ")
    for entity, plain in (("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&copy;", "©"), ("&middot;", "·"), ("&amp;", "&")):
        out = F.replace(out, F.lit(entity), F.lit(plain))
    return out


def units(docs: DataFrame, id_col: str, text_col: str, unit: str | tuple[str, int] = "document", pattern: str = WORD, min_len: int = 1) -> DataFrame:
    """(unit_id, doc_id, words): one row for each document, paragraph, sentence, or ("window", w) of w words.

    Within documents unit_id is a struct of the document's id and the unit's number; units without words stay.
    """
    doc, text = F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit(""))
    if unit == "document":
        return docs.select(F.col(id_col).alias("unit_id"), doc, word_set(text, pattern, min_len).alias("words"))
    if unit in ("paragraph", "sentence"):
        parts = F.split(text, "\n" if unit == "paragraph" else r"(?<=[.!?])\s+")
        rows = docs.select(doc, F.posexplode(parts).alias("no", "part"))
        return rows.select(F.struct("doc_id", "no").alias("unit_id"), "doc_id", word_set(F.col("part"), pattern, min_len).alias("words"))
    kind, width = unit
    if kind != "window" or width < 1:
        raise ValueError(f"unknown unit {unit!r}")
    rows = docs.select(doc, words(text, pattern, min_len).alias("all"))
    starts = F.sequence(F.lit(0), F.greatest(F.size("all") - 1, F.lit(0)), F.lit(width))
    rows = rows.select("doc_id", "all", F.posexplode(starts).alias("no", "at"))
    return rows.select(F.struct("doc_id", "no").alias("unit_id"), "doc_id", F.array_sort(F.array_distinct(F.slice("all", F.col("at") + 1, width))).alias("words"))
