"""Quality classifier: hashed word n-grams, logistic regression trained by follow-the-regularised-leader.

Features are the word n-grams of one to GRAMS words (lower-cased A-Z), hashed to 2**BITS
buckets; a bucket hit c times weighs 1 + ln c, and a text's weights have unit length.  Weights are learned in one
executor task from at most MAX_TRAIN labelled documents (a documented bound; the rows
are those of least hash, so the choice is the same on each run).  Scoring is a sparse
dot product over every whole text.

Defined results: an empty or null text scores by the intercept alone; labels that are
null or lie on unknown documents are not used; a doc_id labelled twice counts by its
least label; without labels every score is 0.5.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from grove.llm.common import as_text, table
from grove.llm.textblock import U64, Block, grams, pieces, whole

BITS, GRAMS = 18, 3
#: Most labelled documents that the fit reads.
MAX_TRAIN = 6_000
EPOCHS = 3
ALPHA, BETA, L1, L2 = 8.0, 1.0, 0.001, 0.001
CACHE_BYTES = 300_000


def held_out(doc_id: Column) -> Column:
    """The third of the ids that the fit never sees."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def follow_leader(examples: list[tuple[np.ndarray, np.ndarray, int]], bits: int = BITS, epochs: int = EPOCHS) -> np.ndarray:
    """Weights (the last is the intercept's) after per-coordinate proximal updates, example by example."""
    z, n = np.zeros((1 << bits) + 1), np.zeros((1 << bits) + 1)

    def weights(at):
        free = np.abs(z[at]) > L1
        return np.where(free, (np.sign(z[at]) * L1 - z[at]) / ((BETA + np.sqrt(n[at])) / ALPHA + L2), 0.0)

    for _ in range(epochs):
        for at, x, y in examples:
            w = weights(at)
            p = 1 / (1 + np.exp(-np.clip(w @ x, -35, 35)))
            g = (p - y) * x
            grown = n[at] + g * g
            z[at] += g - (np.sqrt(grown) - np.sqrt(n[at])) / ALPHA * w
            n[at] = grown
    return weights(np.arange((1 << bits) + 1))


def features(block: Block, bits: int = BITS, size: int = GRAMS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text, bucket, weight) of every bucket that a text hits, texts in order."""
    words = block.words()
    h = words.hashes(lower=True)
    buckets, texts = [h], [words.text]
    for n in range(2, size + 1):
        at = np.flatnonzero(whole(words.first, len(h), n))
        buckets.append(grams(h, n)[at])
        texts.append(words.text[at])
    key = (np.concatenate(texts).astype(U64) << U64(bits)) | (np.concatenate(buckets) >> U64(64 - bits))
    key, count = np.unique(key, return_counts=True)
    text, x = (key >> U64(bits)).astype(np.int64), 1 + np.log(count)
    length = np.sqrt(np.bincount(text, weights=x * x, minlength=block.n))
    return text, (key & U64((1 << bits) - 1)).astype(np.int64), x / length[text]


def featurised(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for rows, block in pieces(batches, "text", CACHE_BYTES):
        text, bucket, weight = features(block)
        cut = np.searchsorted(text, np.arange(block.n + 1)).tolist()
        at = [bucket[a:b].astype(np.int32).tobytes() for a, b in zip(cut[:-1], cut[1:])]
        x = [weight[a:b].astype(np.float32).tobytes() for a, b in zip(cut[:-1], cut[1:])]
        yield pa.RecordBatch.from_arrays([rows.column("doc_id"), rows.column("y"), pa.array(at, pa.binary()), pa.array(x, pa.binary())], names=["doc_id", "y", "at", "x"])


def fitted(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    examples = []
    for batch in rows:
        for row in batch.to_pylist():
            at = np.append(np.frombuffer(row["at"], np.int32), 1 << BITS)
            examples.append((at, np.append(np.frombuffer(row["x"], np.float32), 1.0), row["y"]))
    w = follow_leader(examples) if examples else np.zeros((1 << BITS) + 1)
    yield pa.RecordBatch.from_pydict({"w": pa.array([w.astype(np.float32).tobytes()], pa.binary())})


def train(docs: DataFrame, labels: DataFrame, label: str = "quality") -> np.ndarray:
    """Weights from the labelled documents outside the held-out third."""
    use = labels.where(F.col("doc_id").isNotNull() & F.col(label).isNotNull() & ~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.min(label).cast("int").alias("y"))
    chosen = use.orderBy(F.md5(F.col("doc_id").cast("string")), "doc_id").limit(MAX_TRAIN)
    rows = docs.select("doc_id", as_text(docs).alias("text")).join(F.broadcast(chosen), "doc_id").mapInArrow(featurised, "doc_id long, y int, at binary, x binary")
    one = rows.repartitionByRange(1, F.md5(F.col("doc_id").cast("string"))).sortWithinPartitions(F.md5(F.col("doc_id").cast("string")), "doc_id", "at")
    found = one.mapInArrow(fitted, "w binary").collect()
    return np.frombuffer(found[0]["w"], np.float32).astype(np.float64) if found else np.zeros((1 << BITS) + 1)


def scored(docs: DataFrame, weights: np.ndarray) -> DataFrame:
    """doc_id, score (0 to 1) and predicted for every row."""
    table_, intercept = weights[:-1].astype(np.float32), float(weights[-1])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, block in pieces(batches, "text", CACHE_BYTES):
            text, bucket, weight = features(block)
            dot = np.bincount(text, weights=table_[bucket] * weight, minlength=block.n)
            score = 1 / (1 + np.exp(-np.clip(dot + intercept, -35, 35)))
            yield pa.RecordBatch.from_arrays([rows.column("doc_id"), pa.array(score), pa.array((score >= 0.5).astype(np.int32))], names=["doc_id", "score", "predicted"])

    return docs.select("doc_id", as_text(docs).alias("text")).mapInArrow(run, "doc_id long, score double, predicted int")


def op5_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    weights = train(docs, table(spark, sf_dir, "labels").select(F.col("doc_id").cast("long").alias("doc_id"), "quality"))
    return scored(docs, weights).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", "predicted")
