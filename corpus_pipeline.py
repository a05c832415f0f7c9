"""A corpus pipeline over ``documents``: each stage works on all rows that the one before kept, and its decisions take effect.

1. documents that the quality classifier rejects go; 2. of each group of near duplicates one document stays; 3. documents that
hold a benchmark item go; 4. personal data is replaced by its kind; 5. texts are encoded, decoded as a check, and written as ids.
"""

from __future__ import annotations

import hashlib

import pyarrow as pa
from quarry import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from quarry.llm import common, op01_decontaminate, op03_bpe, op05_pii, op07_quality, op10_setjoin
from quarry.llm.vocab import public_path


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return op07_quality.keep_good(docs, common.table(spark, sf_dir, "labels"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return op10_setjoin.keep_one(docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return common.without(docs, op01_decontaminate.contamination(docs, common.table(spark, sf_dir, "benchmark")))


def redact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    common.small_batches(spark)
    model = op05_pii.span_model()

    def change(texts: list[str]) -> list[str]:
        return [op05_pii.redact(text, every) for text, (_, every) in zip(texts, op05_pii.find_spans(texts, model), strict=True)]

    return common.change_text(docs, change)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """(doc_id, lang, source, n_tokens, ids, text_sha256); the digest is that of the decoded ids."""
    common.small_batches(spark)
    path, pattern = public_path(op03_bpe.VOCABULARY), _tokenizer_assets.PATTERN

    def make():
        own = op03_bpe.codec(path, pattern)

        def step(batch: pa.RecordBatch) -> dict:
            ids = own.encode_arrays(batch.column(3).to_pylist())
            digest = [hashlib.sha256(own.decode(x.tolist()).encode("utf-8", "surrogatepass")).hexdigest() for x in ids]
            return {"doc_id": batch.column(0), "lang": batch.column(1), "source": batch.column(2), "n_tokens": list(map(len, ids)), "ids": common.int_lists(ids), "text_sha256": digest}

        return step

    return common.map_batches(docs.select("doc_id", "lang", "source", common.text_column().alias("text")), "doc_id bigint,lang string,source string,n_tokens bigint,ids array<int>,text_sha256 string", make)


STAGES = [("quality classifier", quality), ("n-gram Jaccard join", near_duplicates), ("benchmark decontamination", decontaminate), ("PII", redact), ("byte-level BPE", encode)]

#: The classifier and the tokenizer have no SQL form; the pipeline is tested against a brute-force version.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = common.staged(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return docs
