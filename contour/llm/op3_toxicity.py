"""Toxicity: FTRL-proximal logistic regression over hashed word n-grams and skip-grams.

Features are the presence of hashed words, their stems (first STEM bytes), neighbouring pairs
and pairs one word apart.
Training walks a bounded sample of labelled documents (``max_docs``, by hash of the id) with a
rate for each coordinate.  A feature counts only if LEAST_DOCS documents of the sample have it,
and the rarer label weighs more, so that both sum up alike.  The L1 term leaves few non-zero
weights, which are the whole model and go to the executors with the scoring function.
Scoring reads whole texts.

Rate, L1 and epochs were chosen by three-fold cross-validation inside the training rows: of the settings with at
most 0.1 % false alarms the one that misses least.

Results for odd input: null or empty text gets the score of the bias alone; null labels and ids
whose labels contradict each other are left out of training; with no labelled row every score is 0.5; rows may repeat; an empty table
gives no rows; columns beyond id and text are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from contour.llm.text import LOWER, U64, lean, mix, payload, slices, span_hash, word_spans

BUCKET_BITS, STEM = 22, 4
MAX_DOCS, EPOCHS, THRESHOLD = 8192, 16, 0.7
LEAST_DOCS, MOST_WEIGHT = 3, 10
ALPHA, BETA, L1, L2 = 3.0, 1.0, 30.0, 1.0

SEPARATOR = np.ones(256, bool)
SEPARATOR[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = False


def features(batch: pa.RecordBatch, column: str, bits: int = BUCKET_BITS) -> tuple[np.ndarray, np.ndarray]:
    """(bucket, row) of every feature of every text; bucket 0 is the bias and is not among them."""
    raw, off = payload(batch.column(batch.schema.get_field_index(column)))
    raw = LOWER[raw]
    start, end, row = word_spans(raw, off, SEPARATOR)
    word = span_hash(raw, start, end)
    stem = end - start > STEM
    out = [word, span_hash(raw, start[stem], start[stem] + STEM, seed=1)]
    rows = [row, row[stem]]
    for gap in (1, 2):
        if len(word) > gap:
            same = row[gap:] == row[:-gap]
            out.append(mix(mix(word[:-gap]) + word[gap:] * U64(2 * gap + 1))[same])
            rows.append(row[gap:][same])
    bucket = (np.concatenate(out) >> U64(64 - bits)).astype(np.int64)
    return np.where(bucket == 0, 1, bucket), np.concatenate(rows)


class Ftrl:
    """Per-coordinate follow-the-regularised-leader state over 2**bits coordinates."""

    def __init__(self, bits: int = BUCKET_BITS, alpha: float = ALPHA, beta: float = BETA, l1: float = L1, l2: float = L2):
        self.alpha, self.beta, self.l1, self.l2 = alpha, beta, l1, l2
        self.z = np.zeros(1 << bits)
        self.n = np.zeros(1 << bits)

    def weights(self, at: np.ndarray) -> np.ndarray:
        z, n = self.z[at], self.n[at]
        shrunk = np.sign(z) * np.maximum(np.abs(z) - np.where(at == 0, 0.0, self.l1), 0.0)
        return -shrunk / ((self.beta + np.sqrt(n)) / self.alpha + self.l2)

    def learn(self, at: np.ndarray, label: int, weight: float = 1.0) -> None:
        w = self.weights(at)
        gradient = weight * (sigmoid(w.sum()) - label)
        n = self.n[at]
        grown = n + gradient * gradient
        self.z[at] += gradient - (np.sqrt(grown) - np.sqrt(n)) / self.alpha * w
        self.n[at] = grown

    def model(self) -> tuple[np.ndarray, np.ndarray]:
        w = self.weights(np.arange(len(self.z)))
        at = np.flatnonzero(w)
        return at, w[at]


def sigmoid(x):
    return 1 / (1 + np.exp(-np.clip(x, -60, 60)))


def fit(docs: DataFrame, labels: DataFrame, max_docs: int = MAX_DOCS, epochs: int = EPOCHS, bits: int = BUCKET_BITS) -> tuple[np.ndarray, np.ndarray]:
    """(coordinate, weight) of the non-zero weights.  docs: doc_id, text; labels: doc_id, label (0 or 1).

    One task sees the features of max_docs rows at most.
    """
    order = F.xxhash64("doc_id")
    # an id whose labels contradict each other teaches nothing
    told = labels.where(F.col("label").isin(0, 1) & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.min("label").alias("label"), F.max("label").alias("other"))
    chosen = told.where("label = other").select(F.col("doc_id").alias("l_id"), "label", order.alias("turn")).orderBy("turn", "l_id").limit(max_docs)
    rows = docs.join(F.broadcast(chosen), docs["doc_id"] == chosen["l_id"]).select("turn", "l_id", "label", "text")

    def extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in slices(whole, "text"):
                bucket, row = features(b, "text", bits)
                both = np.unique(row << bits | bucket)
                ends = np.searchsorted(both >> bits, np.arange(b.num_rows + 1)).astype(np.int32)
                lists = pa.ListArray.from_arrays(pa.array(ends), pa.array((both & ((1 << bits) - 1)).astype(np.int32)))
                yield pa.RecordBatch.from_arrays([*(b.column(i) for i in range(3)), lists], ["turn", "doc_id", "label", "at"])

    def train(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = {}
        for b in batches:
            at = b.column(3)
            for i, (turn, doc, label) in enumerate(zip(*(b.column(k).to_pylist() for k in range(3)))):
                seen[turn, doc] = (label, np.asarray(at[i].values, np.int64))
        learner = Ftrl(bits)
        held = np.bincount(np.concatenate([a for _, a in seen.values()]), minlength=1 << bits) if seen else None
        rows = [(label, np.append(0, a[held[a] >= LEAST_DOCS])) for label, a in (seen[k] for k in sorted(seen))]
        ones = sum(label for label, _ in rows)
        weight = min(max((len(rows) - ones) / max(ones, 1), 1.0), MOST_WEIGHT)
        for _ in range(epochs):
            for label, a in rows:
                learner.learn(a, label, weight if label else 1.0)
        at, w = learner.model() if seen else (np.zeros(0, np.int64), np.zeros(0))
        yield pa.RecordBatch.from_arrays([pa.array(at, pa.int64()), pa.array(w, pa.float64())], ["at", "w"])

    found = rows.mapInArrow(lean(extract), "turn long, doc_id long, label int, at array<int>").repartition(1).mapInArrow(train, "at long, w double").toArrow()
    return found.column("at").to_numpy(), found.column("w").to_numpy()


def score(docs: DataFrame, model: tuple[np.ndarray, np.ndarray], id_col: str = "doc_id", text_col: str = "text", bits: int = BUCKET_BITS) -> DataFrame:
    """doc_id and score (0 to 1) of every row."""
    at, w = model

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = np.zeros(1 << bits)
        table[at] = w
        for whole in batches:
            for b in slices(whole, "text"):
                bucket, row = features(b, "text", bits)
                live = table[bucket] != 0
                pair = np.unique(row[live] << bits | bucket[live])
                total = table[0] + np.bincount(pair >> bits, table[pair & ((1 << bits) - 1)], b.num_rows)
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(sigmoid(total), pa.float64())], ["doc_id", "score"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(lean(run), f"doc_id {kind}, score double")


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(3)) == 1, F.lit(False))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").where(~held_out(F.col("doc_id"))).select("doc_id", F.col("toxic").cast("int").alias("label"))
    scored = score(docs, fit(docs, labels))
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
