"""Benchmark decontamination: n-gram seeds join passages to test items, then local alignment scores the copies.

Words are lower-cased runs of word characters. Every n-gram of an item is a seed, whether rare or common in the corpus, so a
copy is met by whichever n-grams its edits left whole; a copy that keeps none (say, every third word changed, for n = 3) is
not met. A document that holds a seed of an item is aligned with it word by word (Smith-Waterman, linear gaps) in a window
around the diagonal of each group of seeds, so edited and paraphrased copies score by what they kept. Windows that share too
few words with the item to reach ``least`` are not aligned; no score is lost by that. The score is divided by that of a
perfect copy; pairs from ``least`` on are reported.

The benchmark is the query side: it goes to the workers in blocks of bounded size, each against all documents. Items with
fewer words than a seed can't be told from chance and are not searched; null or empty texts on either side match nothing.
Repeated document rows are scored alike and reported once with their doc_id; repeated items are reported under each item_id.
"""

from __future__ import annotations

import re
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quarry.llm import common

SEED_WORDS = 3
LEAST = 0.5
BLOCK_CHARS = 2_000_000
MATCH, MISMATCH, GAP = 2.0, -1.0, -1.0
_WORD = re.compile(r"\w+")


def words_of(text: str) -> list[str]:
    return _WORD.findall(text.lower())


class SeedIndex:
    """n-grams of a block of items: ``keys`` sorted, with the (item, place) of each in ``owners``."""

    def __init__(self, items: list[tuple[int, str]], n: int = SEED_WORDS):
        self.n = n
        self.ids = [i for i, _ in items]
        self.words = [words_of(text) for _, text in items]
        self.numbers: dict[str, int] = {}
        for word in (w for words in self.words for w in words):
            self.numbers.setdefault(word, len(self.numbers) + 1)
        self.base = len(self.numbers) + 1
        if self.base**n >= 2**63:
            raise ValueError("a block of items holds too many distinct words")
        self.coded = [np.array([self.numbers[w] for w in words], np.int64) for words in self.words]
        places = defaultdict(list)
        for item, coded in enumerate(self.coded):
            for place, key in enumerate(self.grams(coded).tolist()):
                places[key].append((item, place))
        self.keys = np.array(sorted(places), np.int64)
        self.owners = [places[key] for key in self.keys.tolist()]

    def grams(self, coded: np.ndarray) -> np.ndarray:
        """Key of the n-gram at each place; 0 where a word is in no item."""
        m = len(coded) - self.n + 1
        if m <= 0:
            return np.zeros(0, np.int64)
        key, known = np.zeros(m, np.int64), np.ones(m, bool)
        for k in range(self.n):
            key = key * self.base + coded[k : k + m]
            known &= coded[k : k + m] > 0
        return np.where(known, key, 0)

    def code(self, text: str) -> np.ndarray:
        get = self.numbers.get
        return np.array([get(w, 0) for w in words_of(text)], np.int64)

    def hits(self, coded: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(places in the document, numbers of the keys found there)."""
        grams = self.grams(coded)
        places = np.flatnonzero(grams)
        if not len(places) or not len(self.keys):
            return places[:0], places[:0]
        at = np.minimum(np.searchsorted(self.keys, grams[places]), len(self.keys) - 1)
        found = self.keys[at] == grams[places]
        return places[found], at[found]


def align(item: np.ndarray, window: np.ndarray) -> tuple[float, int]:
    """Best local score of item against window and the place after its last word in the window."""
    slide = -GAP * np.arange(1, len(window) + 1)
    above, best, end = np.zeros(len(window)), 0.0, 0
    diagonal = np.zeros(len(window))
    for word in item:
        diagonal[1:] = above[:-1]
        diagonal[0] = 0
        fresh = np.maximum(diagonal + np.where(window == word, MATCH, MISMATCH), np.maximum(above + GAP, 0))
        above = np.maximum.accumulate(fresh + slide) - slide
        top = int(above.argmax())
        if above[top] > best:
            best, end = float(above[top]), top + 1
    return best, end


def reachable(item: np.ndarray, window: np.ndarray) -> float:
    """No alignment scores more: each match takes a place of the item and one of the window that hold a word of both."""
    return MATCH * min(np.isin(item, window).sum(), np.isin(window, item).sum())


def matches(index: SeedIndex, text: str, least: float) -> list[tuple[int, float, int, int]]:
    """(item number, score, first and last+1 word) of the best alignment with each item that reaches least."""
    coded = index.code(text)
    places, numbers = index.hits(coded)
    starts = defaultdict(set)
    for place, number in zip(places.tolist(), numbers.tolist(), strict=True):
        for item, offset in index.owners[number]:
            starts[item].add(place - offset)
    out = []
    for item, diagonals in starts.items():
        own, best = index.coded[item], (0.0, 0, 0)
        pad = len(own) // 2 + 2
        ordered = sorted(diagonals)
        low = high = ordered[0]
        for d in [*ordered[1:], None]:
            if d is not None and d - high <= pad:
                high = d
                continue
            a, b = max(0, low - pad), min(len(coded), high + len(own) + pad)
            if reachable(own, coded[a:b]) / (MATCH * len(own)) >= least:
                score, end = align(own, coded[a:b])
                if score > best[0]:
                    _, back = align(own[::-1], coded[a : a + end][::-1])
                    best = (score, a + end - back, a + end)
            if d is not None:
                low = high = d
        relative = best[0] / (MATCH * len(own))
        if relative >= least:
            out.append((item, relative, best[1], best[2]))
    return out


def blocks(benchmark: DataFrame, limit: int = BLOCK_CHARS) -> Iterator[list[tuple[int, str]]]:
    """The items in blocks of at most about ``limit`` characters, so that the driver and each worker hold one block."""
    held, block = 0, []
    rows = benchmark.select(F.col("item_id").cast("bigint").alias("item_id"), common.text_column().alias("text")).where("item_id is not null").orderBy("item_id", "text")
    for row in rows.toLocalIterator():
        block.append((row["item_id"], row["text"]))
        held += len(row["text"])
        if held >= limit:
            yield block
            held, block = 0, []
    if block:
        yield block


def contamination(docs: DataFrame, benchmark: DataFrame, least: float = LEAST, n: int = SEED_WORDS) -> DataFrame:
    """(doc_id, item_id, score, first_word, last_word): a row for each document and item whose alignment reaches least;
    places count words from 0, the last one is exclusive."""
    spark = docs.sparkSession
    common.small_batches(spark)
    schema = "doc_id bigint,item_id bigint,score double,first_word bigint,last_word bigint"
    rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), common.text_column().alias("text"))
    out = spark.createDataFrame([], schema.replace(",", ", "))
    for block in blocks(benchmark):
        index = SeedIndex(block, n)
        if not len(index.keys):
            continue
        shared = spark.sparkContext.broadcast(index)  # at most a block

        def make(shared=shared):
            def step(batch: pa.RecordBatch) -> dict:
                own = shared.value
                found = [(doc, own.ids[item], score, a, b) for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) for item, score, a, b in matches(own, text, least)]
                return dict(zip(("doc_id", "item_id", "score", "first_word", "last_word"), map(list, zip(*found, strict=True)) if found else [[]] * 5, strict=True))

            return step

        out = out.unionByName(common.map_batches(rows, schema, make))
    return out.groupBy("doc_id", "item_id").agg(F.max(F.struct("score", "first_word", "last_word")).alias("best")).select("doc_id", "item_id", "best.*")


def op1_benchmark_leaks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item, whole, edited or paraphrased."""
    return contamination(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "benchmark"))
