"""Substring deduplication: rolling hashes of every 50-word window, merged to maximal removal intervals.

A word is removed if a window of `width` consecutive words that covers it also starts
in a document with a smaller id.  Null and short texts lose nothing; see repeats for
null ids and repeated rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grove.llm.common import table
from grove.llm.repeats import Plan, Unit, removal_mask
from grove.llm.textblock import Block

WIDTH, INNER = 50, 25


def unit(width: int = WIDTH) -> Unit:
    return Unit("word", width, max(1, (width + 1) // 2))


def word_removals(docs: DataFrame, width: int = WIDTH, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """Per row: doc_id, n_words, n_removed, the removal intervals in words, and the kept words joined by one space."""
    what = unit(width)

    def finish(block: Block, rows: pa.RecordBatch, spans: list) -> pa.RecordBatch:
        words = block.words()
        gone = removal_mask(spans, words.first)
        buf = block.buf.tobytes()
        starts, ends = words.start.tolist(), words.end.tolist()
        kept, removed, where = [], [], []
        for i in range(block.n):
            a, b = int(words.first[i]), int(words.first[i + 1])
            if spans[i] is not None:
                use = (np.flatnonzero(~gone[a:b]) + a).tolist()
                s, e = spans[i]
                where.append([{"start": x, "end": y} for x, y in zip(s.tolist(), e.tolist())])
            else:
                use = range(a, b)
                where.append([])
            removed.append(b - a - len(use))
            kept.append(b" ".join([buf[starts[j] : ends[j]] for j in use]))
        return pa.RecordBatch.from_pydict({"doc_id": rows.column("doc_id"), "n_words": pa.array(words.count, pa.int64()), "n_removed": pa.array(removed, pa.int64()), "spans": pa.array(where, pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))), "kept_text": pa.array(kept, pa.binary()).cast(pa.string())})

    return Plan(docs, what, id_column, text_column).apply(finish, "doc_id long, n_words long, n_removed long, spans array<struct<start: long, end: long>>, kept_text string")


def op1_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return word_removals(table(spark, sf_dir, "documents")).select("doc_id", "n_words", "n_removed", F.sha2(F.encode("kept_text", "UTF-8"), 256).alias("kept_sha256"))


ORACLE_SQL = """
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
win AS (SELECT doc_id, i, md5(array_to_string(w[i:i + 49], ' ')) AS h FROM d, LATERAL (SELECT unnest(range(1, len(w) - 48)) AS i)),
first AS (SELECT h, min(doc_id) AS m FROM win GROUP BY h),
hit AS (SELECT win.doc_id, win.i FROM win JOIN first USING (h) WHERE win.doc_id > first.m),
gone AS (SELECT DISTINCT doc_id, i + j AS p FROM hit, (SELECT unnest(range(0, 50)) AS j)),
lists AS (SELECT doc_id, list(p) AS ps FROM gone GROUP BY doc_id)
SELECT d.doc_id, len(d.w)::BIGINT AS n_words, coalesce(len(ps), 0)::BIGINT AS n_removed,
       sha256(array_to_string(CASE WHEN ps IS NULL THEN d.w ELSE list_filter(d.w, lambda x, k: NOT list_contains(ps, k)) END, ' ')) AS kept_sha256
FROM d LEFT JOIN lists USING (doc_id)
"""
