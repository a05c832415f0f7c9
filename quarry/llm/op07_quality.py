"""Quality scores: random-indexing word vectors, pooled per document, then a two-layer network with calibrated output.

Words and runs of punctuation are hashed to a fixed number of buckets. Each bucket has a sparse random index vector (a few
places of +1 or -1, from its number); a bucket's word vector is the sum of the index vectors of what stood within two places
of it anywhere in the corpus. Every task adds up one matrix of fixed size; the matrices are added block by block, and the sum
(its size does not depend on the corpus) is what the scorers share. A document is the mean and the spread of its words'
vectors, with the logarithm of its length.

The network is fitted on at most ``max_rows`` labelled rows, those with the smallest hash of doc_id among labelled rows
whose crc32(doc_id as text) mod 4 is not 2. One in five of them is kept from the fit: it picks the epoch and the temperature.
Labels, language, source and doc_id are no inputs of a score. Null, empty and very long texts all get a score; a document
without words has the zero vector. Without any usable label the score is 0.5 for all.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quarry.llm import common

BUCKETS = 1 << 14
WIDTH = 32
BLOCKS = 16
REACH = 2
MAX_ROWS = 20_000
THRESHOLD = 0.7
_UNITS = re.compile(r"\w+|[^\w\s]+")


def buckets_of(text: str) -> np.ndarray:
    """Bucket numbers of a text's words and punctuation runs, in order."""
    memo, out = common.only_cache("word buckets", dict), []
    if len(memo) > 250_000:
        memo.clear()
    for unit in _UNITS.findall(text):
        bucket = memo.get(unit)
        if bucket is None:
            bucket = memo[unit] = zlib.crc32(unit.encode("utf-8", "surrogatepass")) % BUCKETS
        out.append(bucket)
    return np.array(out, np.int64)


def index_vectors(seed: int = 11, places: int = 2) -> tuple[np.ndarray, np.ndarray]:
    """For each bucket the places of its index vector and their signs."""
    r = np.random.default_rng(seed)
    return r.integers(0, WIDTH, (BUCKETS, places)), r.choice(np.array([-1.0, 1.0]), (BUCKETS, places))


def word_vectors(docs: DataFrame) -> np.ndarray:
    """(BUCKETS, WIDTH) float32, rows of length 1 (0 for buckets that never had a neighbour)."""
    common.small_batches(docs.sparkSession)
    size = BUCKETS * WIDTH // BLOCKS

    def collect(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        places, signs = index_vectors()
        total, held, kept = np.zeros(BUCKETS * WIDTH), 0, []
        gap = np.full(REACH, -1)
        for batch in batches:
            for text in batch.column(0).to_pylist():
                own = buckets_of(text)
                held += len(own)
                kept.append(own)
                if held > 400_000:  # the matrix is only visited once for many documents
                    _flush(total, kept, places, signs, gap)
                    kept, held = [], 0
        _flush(total, kept, places, signs, gap)
        if total.any():
            yield pa.RecordBatch.from_pydict({"block": pa.array(range(BLOCKS), pa.int32()), "sums": pa.array([total[i * size : (i + 1) * size].astype(np.float32).tobytes() for i in range(BLOCKS)], pa.binary())})

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for block, part in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                sums[block] = sums.get(block, 0) + np.frombuffer(part.as_buffer(), np.float32).astype(np.float64)
        if sums:
            yield pa.RecordBatch.from_pydict({"block": pa.array(list(sums), pa.int32()), "sums": pa.array([x.astype(np.float32).tobytes() for x in sums.values()], pa.binary())})

    parts = docs.select(common.text_column()).mapInArrow(collect, "block int, sums binary")
    whole = parts.repartition(BLOCKS, "block").mapInArrow(add, "block int, sums binary")
    matrix = np.zeros((BLOCKS, size), np.float32)
    for row in whole.toLocalIterator():  # BLOCKS rows of fixed size
        matrix[row["block"]] += np.frombuffer(row["sums"], np.float32)
    matrix = matrix.reshape(BUCKETS, WIDTH)
    length = np.linalg.norm(matrix, axis=1, keepdims=True)
    return np.where(length > 0, matrix / np.maximum(length, 1e-9), 0).astype(np.float32)


def _flush(total: np.ndarray, kept: list[np.ndarray], places: np.ndarray, signs: np.ndarray, gap: np.ndarray) -> None:
    """Add many documents at once; a gap between them keeps them from being neighbours."""
    if not kept:
        return
    line = np.concatenate([x for own in kept for x in (own, gap)])
    for step in range(1, REACH + 1):
        left, right = line[:-step], line[step:]
        both = (left >= 0) & (right >= 0)
        left, right = left[both], right[both]
        for here, there in ((left, right), (right, left)):
            for k in range(places.shape[1]):
                total += np.bincount(here * WIDTH + places[there, k], signs[there, k], len(total))


def pooled(texts: list[str], vectors: np.ndarray) -> np.ndarray:
    """Mean, spread and log length for each text."""
    out = np.zeros((len(texts), 2 * WIDTH + 1), np.float32)
    for i, text in enumerate(texts):
        own = buckets_of(text)
        if len(own):
            counts = np.bincount(own)
            which = np.flatnonzero(counts)
            weight = (counts[which] / len(own)).astype(np.float32)
            mine = vectors[which]
            mean = weight @ mine
            out[i, :WIDTH] = mean
            out[i, WIDTH : 2 * WIDTH] = np.sqrt(np.maximum(weight @ (mine * mine) - mean * mean, 0))
            out[i, -1] = np.log1p(len(own))
    return out


def document_vectors(docs: DataFrame, vectors: np.ndarray) -> DataFrame:
    """(doc_id, vec binary) for every row."""
    shared = docs.sparkSession.sparkContext.broadcast(vectors)  # BUCKETS x WIDTH floats, whatever the corpus

    def make():
        def step(batch: pa.RecordBatch) -> dict:
            return {"doc_id": batch.column(0), "vec": [row.tobytes() for row in pooled(batch.column(1).to_pylist(), shared.value)]}

        return step

    return common.map_batches(docs.select(F.col("doc_id").cast("bigint"), common.text_column()), "doc_id bigint,vec binary", make)


@dataclass
class Network:
    """Two layers over standardised inputs; ``temperature`` divides the output before the logistic function."""

    centre: np.ndarray
    scale: np.ndarray
    w1: np.ndarray
    b1: np.ndarray
    w2: np.ndarray
    b2: float
    temperature: float = 1.0

    def logits(self, x: np.ndarray) -> np.ndarray:
        return np.tanh((x - self.centre) / self.scale @ self.w1 + self.b1) @ self.w2 + self.b2

    def scores(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.logits(x) / self.temperature, -30, 30)))


def fit(x: np.ndarray, y: np.ndarray, hidden: int = 24, epochs: int = 60, batch: int = 256, rate: float = 0.01, decay: float = 1e-4, seed: int = 5) -> Network:
    """Adam on the logistic loss; every fifth row is kept from it and chooses the epoch and the temperature by its loss."""
    r = np.random.default_rng(seed)
    held = np.arange(len(y)) % 5 == 4
    xt, yt, xv, yv = x[~held].astype(float), y[~held].astype(float), x[held].astype(float), y[held].astype(float)
    if not len(yv):
        xv, yv = xt, yt
    net = Network(xt.mean(0), xt.std(0) + 1e-3, r.normal(0, 1 / np.sqrt(x.shape[1]), (x.shape[1], hidden)), np.zeros(hidden), r.normal(0, 1 / np.sqrt(hidden), hidden), 0.0)
    names, moments, t = ("w1", "b1", "w2", "b2"), {}, 0
    best = (np.inf, None)
    z = (xt - net.centre) / net.scale
    for _ in range(epochs):
        order = r.permutation(len(yt))
        for a in range(0, len(yt), batch):
            rows = order[a : a + batch]
            h = np.tanh(z[rows] @ net.w1 + net.b1)
            p = 1 / (1 + np.exp(-np.clip(h @ net.w2 + net.b2, -30, 30)))
            slope = (p - yt[rows]) / len(rows)
            back = np.outer(slope, net.w2) * (1 - h * h)
            grads = {"w1": z[rows].T @ back + decay * net.w1, "b1": back.sum(0), "w2": h.T @ slope + decay * net.w2, "b2": slope.sum()}
            t += 1
            for name in names:
                m, v = moments.get(name, (0.0, 0.0))
                m, v = 0.9 * m + 0.1 * grads[name], 0.999 * v + 0.001 * grads[name] ** 2
                moments[name] = (m, v)
                setattr(net, name, getattr(net, name) - rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8))
        loss = _loss(net.logits(xv), yv, 1.0)
        if loss < best[0] - 1e-6:
            best = (loss, Network(net.centre, net.scale, net.w1.copy(), net.b1.copy(), net.w2.copy(), float(net.b2)))
    net = best[1] or net
    temperatures = np.exp(np.linspace(np.log(0.3), np.log(8), 60))
    logits = net.logits(xv)
    net.temperature = float(temperatures[np.argmin([_loss(logits, yv, k) for k in temperatures])])
    return net


def _loss(logits: np.ndarray, y: np.ndarray, temperature: float) -> float:
    z = np.clip(logits / temperature, -30, 30)
    return float(np.mean(np.logaddexp(0, z) - y * z))


def training_rows(docs: DataFrame, labels: DataFrame, vectors: np.ndarray, max_rows: int = MAX_ROWS) -> tuple[np.ndarray, np.ndarray]:
    """Vectors and labels of the bounded sample of labelled rows, in an order that does not depend on partitioning."""
    usable = labels.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("quality").alias("label")).where(F.col("label").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out())
    chosen = usable.groupBy("doc_id").agg(F.max("label").alias("label")).withColumn("place", F.xxhash64("doc_id")).orderBy("place", "doc_id").limit(max_rows)
    chosen = {row["doc_id"]: (row["place"], row["label"]) for row in chosen.collect()}  # max_rows at most
    if not chosen:
        return np.zeros((0, 2 * WIDTH + 1)), np.zeros(0)
    wanted = docs.sparkSession.createDataFrame([(i,) for i in chosen], "doc_id bigint")
    mine = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").join(F.broadcast(wanted), "doc_id", "left_semi")
    found = {row["doc_id"]: row["vec"] for row in document_vectors(mine, vectors).toLocalIterator()}  # a row for each chosen id, repeated ids apart
    order = sorted(found, key=lambda i: (chosen[i][0], i))
    if not order:
        return np.zeros((0, 2 * WIDTH + 1)), np.zeros(0)
    return np.stack([np.frombuffer(found[i], np.float32) for i in order]), np.array([chosen[i][1] for i in order], float)


def train(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_ROWS) -> tuple[np.ndarray, Network | None]:
    """Word vectors of the corpus, and the network (none if the sample lacks one of the two labels)."""
    vectors = word_vectors(docs)
    x, y = training_rows(docs, labels, vectors, max_rows)
    return vectors, fit(x, y) if len(set(y)) > 1 else None


def scores_of(texts: list[str], vectors: np.ndarray, net: Network | None) -> np.ndarray:
    return net.scores(pooled(texts, vectors).astype(float)) if net else np.full(len(texts), 0.5)


def held_out():
    return F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 4 == 2, F.lit(False))


def score_documents(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_ROWS) -> DataFrame:
    """(doc_id, held_out, score, predicted) for every row of docs; repeated rows stay."""
    vectors, net = train(docs, labels, max_rows)
    shared = docs.sparkSession.sparkContext.broadcast((vectors, net))  # BUCKETS x WIDTH floats, whatever the corpus

    def make():
        def step(batch: pa.RecordBatch) -> dict:
            p = scores_of(batch.column(1).to_pylist(), *shared.value)
            return {"doc_id": batch.column(0), "score": p, "predicted": (p >= THRESHOLD).astype(np.int32)}

        return step

    scored = common.map_batches(docs.select(F.col("doc_id").cast("bigint"), common.text_column()), "doc_id bigint,score double,predicted int", make)
    return scored.select("doc_id", held_out().alias("held_out"), "score", "predicted")


def keep_good(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_ROWS) -> DataFrame:
    """The rows of docs, with all their columns, whose text is predicted good. Without a network all stay."""
    vectors, net = train(docs, labels, max_rows)
    if net is None:
        return docs
    shared = docs.sparkSession.sparkContext.broadcast((vectors, net))  # BUCKETS x WIDTH floats, whatever the corpus

    def keep(texts: list[str]) -> np.ndarray:
        return scores_of(texts, *shared.value) >= THRESHOLD

    return common.filter_rows(docs, keep)


def op7_quality_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quality scores of every whole text of documents."""
    return score_documents(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "labels"))
