"""Token ids in Parquet: list columns, dictionary and delta encodings, bounded row groups and pages with indexes.

A store is a folder of Parquet files in ascending doc_id order, each with the columns doc_id, part, local_start, n_tokens
and ids. Ids are dictionary-encoded; the other columns are delta-encoded (version 2 pages). Row groups and pages are kept
small and carry column indexes, so a read of a few documents fetches a few pages, and a read of the metadata fetches no ids.
A document's place in the whole stream is its part's base plus local_start; bases are sums over parts and need only the
metadata, so the store is written in one pass.
"""

from __future__ import annotations

import uuid
import zlib
from array import array

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from quarry.llm import common
from quarry.llm.pieces import splitter
from quarry.llm.vocab import load_tokenizer, public_path

VOCABULARY = "byte_bpe_50k.json"
END_ID = 0

#: Parquet writer settings of a store.
LAYOUT = {
    "compression": "zstd",
    "parquet.writer.version": "v2",
    "parquet.block.size": str(16 << 20),
    "parquet.page.size": str(128 << 10),
    "parquet.page.row.count.limit": "2000",
    "parquet.enable.dictionary": "false",
    "parquet.enable.dictionary#ids.list.element": "true",
    "parquet.dictionary.page.size": str(1 << 20),
}


class PieceMemo(dict):
    """Piece to its packed ids; the library's model is asked for a piece that is not held. Bounded: full, it starts afresh."""

    def __init__(self, tokenizer, kind: str, limit: int):
        super().__init__()
        self.model, self.limit = tokenizer.model, limit
        self.kind = {"<u2": "H", "<u4": "I"}[kind]  # workers are little-endian
        self.alphabet = _byte_letters()

    def __missing__(self, piece: str) -> bytes:
        letters = piece.encode("utf-8", "surrogatepass").decode("latin-1").translate(self.alphabet)
        packed = array(self.kind, [token.id for token in self.model.tokenize(letters)]).tobytes()
        if len(self) >= self.limit:
            self.clear()
        if len(piece) <= 64:
            self[piece] = packed
        return packed


def _byte_letters() -> dict[int, str]:
    """The printable letter by which byte-level vocabularies spell each byte: itself where printable, else from 256 on."""
    itself = {*range(33, 127), *range(161, 173), *range(174, 256)}
    others = (b for b in range(256) if b not in itself)
    return {b: chr(b) for b in itself} | {b: chr(256 + i) for i, b in enumerate(others)}


class PieceEncoder:
    """Whole texts by the tokenizers library, whose model is asked once for each distinct piece while a bounded memo holds it.

    A byte-level model never merges across the pieces of its public pattern, so a text's ids are its pieces' ids in order.
    Texts that spell a special token are given to the library whole. Ids are packed little-endian, in two bytes if they fit.
    """

    def __init__(self, path: str, pattern: str, memo: int = 500_000):
        self.tokenizer = load_tokenizer(path)
        self.split = splitter(pattern)
        self.special = [token.content for token in self.tokenizer.get_added_tokens_decoder().values()]
        self.kind = "<u2" if self.tokenizer.get_vocab_size() <= 1 << 16 else "<u4"
        self.width = int(self.kind[-1])
        self.memo = PieceMemo(self.tokenizer, self.kind, memo)

    def encode(self, text: str) -> bytes:
        if any(s in text for s in self.special):
            return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, self.kind).tobytes()
        return b"".join(map(self.memo.__getitem__, self.split(text)))


def piece_encoder(path: str, pattern: str) -> PieceEncoder:
    return common.only_cache(("pieces", path, pattern), lambda: PieceEncoder(path, pattern))


def write_store(docs: DataFrame, path: str, vocabulary: str, pattern: str, end_id: int = END_ID) -> None:
    """Encode every whole text (null: empty), append end_id and write the store. Rows of one doc_id are
    ordered by their texts: by length, then by a hash, then by the text itself; so the store is the same however rows arrive, but
    for the cuts between its files. An empty table gives a store without rows."""
    common.small_batches(docs.sparkSession)
    rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), common.text_column().alias("text")).withColumn("tie", F.octet_length("text")).withColumn("mark", F.xxhash64("text"))
    rows = rows.repartitionByRange("doc_id", "tie", "mark").sortWithinPartitions("doc_id", "tie", "mark", "text").select("doc_id", "text")

    def make():
        encoder = piece_encoder(vocabulary, pattern)
        part, place = TaskContext.get().partitionId(), [0]
        end = np.array([end_id], encoder.kind).tobytes()

        def step(batch: pa.RecordBatch) -> dict:
            packed = [encoder.encode(text) + end for text in batch.column(1).to_pylist()]
            n = np.fromiter(map(len, packed), np.int64, len(packed)) // encoder.width
            ends = np.cumsum(n)
            flat = np.frombuffer(b"".join(packed), encoder.kind).astype(np.int32)
            starts = place[0] + ends - n
            place[0] += int(ends[-1])
            offsets = np.concatenate([[0], ends]).astype(np.int32)
            return {"doc_id": batch.column(0), "part": [part] * len(n), "local_start": starts, "n_tokens": n, "ids": pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat))}

        return step

    common.map_batches(rows, "doc_id bigint,part int,local_start bigint,n_tokens bigint,ids array<int>", make).write.options(**LAYOUT).parquet(path)


def part_bases(store: DataFrame) -> DataFrame:
    """(part, base): ids before each part; reads metadata columns only. One row for each file."""
    parts = store.groupBy("part").agg(F.sum("n_tokens").alias("size"), F.min(F.struct(F.col("doc_id"), F.col("part"))).alias("first"))
    before = Window.orderBy("first").rowsBetween(Window.unboundedPreceding, -1)
    return parts.select("part", F.coalesce(F.sum("size").over(before), F.lit(0)).alias("base"))


def read_store(spark: SparkSession, path: str, wanted=None, with_ids: bool = True) -> DataFrame:
    """(doc_id, start, n_tokens[, ids]) of the documents that the filter ``wanted`` on doc_id keeps (all if None)."""
    store = spark.read.schema("doc_id bigint, part int, local_start bigint, n_tokens bigint, ids array<int>").parquet(path)
    bases = part_bases(store)
    rows = store if wanted is None else store.where(wanted)
    columns = ["doc_id", (F.col("base") + F.col("local_start")).alias("start"), "n_tokens", *(["ids"] if with_ids else [])]
    return rows.join(F.broadcast(bases), "part").select(*columns)  # a row for each file


def list_checksums(rows: DataFrame) -> DataFrame:
    """crc32 of each list of ids as little-endian unsigned 32-bit integers."""

    def make():
        def step(batch: pa.RecordBatch) -> dict:
            lists = batch.column(3)
            flat = lists.flatten().to_numpy(zero_copy_only=False).view("<u4")
            ends = (lists.offsets.to_numpy() - lists.offsets[0].as_py()).tolist()
            return {"doc_id": batch.column(0), "start": batch.column(1), "n_tokens": batch.column(2), "ids_crc32": [zlib.crc32(flat[a:b]) for a, b in zip(ends[:-1], ends[1:], strict=True)]}

        return step

    return common.map_batches(rows.select("doc_id", "start", "n_tokens", "ids"), "doc_id bigint,start bigint,n_tokens bigint,ids_crc32 bigint", make)


def op8_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Write documents to a store in the shared folder, read it back and give places and checksums."""
    from quarry import _tokenizer_assets

    path = f"{common.scratch_root(spark)}/tokens-{uuid.uuid4().hex}"
    write_store(common.table(spark, sf_dir, "documents"), path, public_path(VOCABULARY), _tokenizer_assets.PATTERN)
    return list_checksums(read_store(spark, path))
