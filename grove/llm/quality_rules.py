"""Quality rules: exact surface counts, and a hashed n-gram log-likelihood ratio against a trusted target.

Two multinomials over hashed token unigrams and bigrams are counted, one over the
trusted documents and one over the whole corpus.  A document's score is the mean over
its n-grams of log p(target) - log p(corpus); the mean makes lengths comparable, and a
fixed threshold decides every document alike.

Defined results: a null or empty text has no words, fails the base rule and scores 0; a
null doc_id is scored like any other; without trusted rows the ratio is 0 for all.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grove.llm.common import as_text, small, table
from grove.llm.textblock import BYTE_BASE, U64, Block, Rolling, covered, grams, mix, pieces, token_grams, whole

BITS = 16
SMOOTHING = 1.0
#: Least mean log ratio of a kept document.
THRESHOLD = -0.25
CACHE_BYTES = 300_000
SYMBOLS = np.zeros(256, bool)
SYMBOLS[list(b"#*$%&|<>")] = True
STATS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def sums(flags: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """How many flags are set in each text."""
    c = np.concatenate([[0], np.cumsum(flags)])
    return c[starts[1:]] - c[starts[:-1]]


def surface(block: Block) -> dict[str, np.ndarray]:
    """The five exact counts of every text."""
    words = block.words()
    buf, n = block.buf, block.n
    out = {"n_words": words.count, "word_chars": sums(words.inside & ((buf & 0xC0) != 0x80), block.starts), "n_symbols": sums(SYMBOLS[buf], block.starts)}
    # lines are runs of other bytes than \n; an empty one holds no word anyway
    inline, edge = buf != 10, block.edges()
    first, last = inline.copy(), inline.copy()
    first[1:] &= ~inline[:-1] | edge[1:-1]
    last[:-1] &= ~inline[1:] | edge[1:-1]
    start, end = np.flatnonzero(first), np.flatnonzero(last) + 1
    own = np.concatenate([[0], np.cumsum(words.inside)])
    has = own[end] > own[start]
    start, end = start[has], end[has]
    text = block.text_of(start)
    line = mix(Rolling(buf.astype(U64) + U64(1), BYTE_BASE).slices(start, end) ^ mix(text.astype(U64)))
    _, kept = np.unique(line, return_index=True)
    out["n_dup_lines"] = np.bincount(text, minlength=n) - np.bincount(text[kept], minlength=n)
    # three-word windows found twice or more in a text
    h = words.hashes()
    ok = np.flatnonzero(whole(words.first, len(h), 3))
    key = mix(grams(h, 3)[ok] ^ mix(words.text[ok].astype(U64))) if len(ok) else np.empty(0, U64)
    o = np.argsort(key, kind="stable")
    tie = key[o][1:] == key[o][:-1]
    twice = np.zeros(len(key), bool)
    twice[o[1:][tie]] = True
    twice[o[:-1][tie]] = True
    hit = ok[twice]
    out["n_repeat_words"] = sums(covered(hit, hit + 3, len(h)), words.first)
    return {k: v.astype(np.int64) for k, v in out.items()}


def gram_counts(docs: DataFrame, trusted: DataFrame, bits: int = BITS) -> DataFrame:
    """bucket, corpus count, target count over every document; trusted: the ids of the target documents."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        corpus, target = np.zeros(1 << bits, np.int64), np.zeros(1 << bits, np.int64)
        for rows, block in pieces(batches, "text", CACHE_BYTES):
            bucket, text = token_grams(block, bits)
            corpus += np.bincount(bucket, minlength=1 << bits)
            good = rows.column("good").to_numpy(zero_copy_only=False).astype(bool)
            if good.any():
                target += np.bincount(bucket[good[text]], minlength=1 << bits)
        use = np.flatnonzero(corpus)
        for a in range(0, len(use), 10_000):
            u = use[a : a + 10_000]
            yield pa.RecordBatch.from_pydict({"bucket": u.astype(np.int32), "corpus": corpus[u], "target": target[u]})

    marked = docs.select("doc_id", as_text(docs).alias("text")).join(small(trusted.select("doc_id", F.lit(True).alias("yes")).where("doc_id is not null").distinct()), "doc_id", "left").select("text", F.coalesce("yes", F.lit(False)).alias("good"))
    return marked.mapInArrow(run, "bucket int, corpus long, target long").groupBy("bucket").agg(F.sum("corpus").alias("corpus"), F.sum("target").alias("target"))


def log_ratio(docs: DataFrame, trusted: DataFrame, bits: int = BITS) -> np.ndarray:
    """log p(target) - log p(corpus) by bucket: 2**bits numbers, whatever the size of the corpus."""
    rows = gram_counts(docs, trusted, bits).toArrow()
    corpus, target = np.zeros(1 << bits), np.zeros(1 << bits)
    at = rows.column("bucket").to_numpy()
    corpus[at], target[at] = rows.column("corpus").to_numpy(), rows.column("target").to_numpy()
    if not target.sum():
        return np.zeros(1 << bits)
    p = lambda n: np.log((n + SMOOTHING) / (n.sum() + SMOOTHING * len(n)))
    # both by the same smoothing mass, so that a bucket seen in neither is neutral
    return p(target) - p(corpus)


def judged(docs: DataFrame, ratio: np.ndarray, threshold: float = THRESHOLD, bits: int = BITS) -> DataFrame:
    """Adds the counts, ratio score, base_failed and kept to every row; other columns pass through."""
    extra = [c for c in docs.columns if c.lower() not in {*STATS, "llr", "base_failed", "kept"}]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, block in pieces(batches, "text", CACHE_BYTES):
            stats = surface(block)
            bucket, text = token_grams(block, bits)
            n = np.bincount(text, minlength=block.n)
            score = np.bincount(text, weights=ratio[bucket], minlength=block.n) / np.maximum(n, 1)
            failed = (stats["n_words"] < 50) | (100 * stats["n_repeat_words"] > 50 * stats["n_words"])
            more = {k: pa.array(v) for k, v in stats.items()} | {"llr": pa.array(score), "base_failed": pa.array(failed), "kept": pa.array(~failed & (score >= threshold))}
            yield pa.RecordBatch.from_arrays([*rows.columns, *more.values()], names=[*rows.schema.names, *more])

    source = docs.select(*[docs[c] for c in extra])
    schema = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in source.schema] + [f"{c} long" for c in STATS] + ["llr double", "base_failed boolean", "kept boolean"])
    return source.mapInArrow(run, schema)


def trusted_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents that people have marked good."""
    return table(spark, sf_dir, "labels").where("doc_id is not null").groupBy("doc_id").agg(F.min("quality").alias("q")).where("q = 1").select("doc_id")


def op4_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return judged(docs, log_ratio(docs, trusted_ids(spark, sf_dir))).drop("text")


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: documents that the rules reject go."""
    ratio = log_ratio(docs, trusted_ids(spark, sf_dir))
    # other columns ride in a struct, so that none of their names can clash with a count's
    packed = docs.select("text", F.struct(*[docs[c] for c in docs.columns if c != "text"]).alias("carry"))
    kept = judged(packed, ratio).where("kept")
    return kept.select(*[F.col("text") if c == "text" else F.col("carry").getField(c).alias(c) for c in docs.columns])
