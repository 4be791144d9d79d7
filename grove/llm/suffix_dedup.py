"""Suffix-array deduplication over the UTF-8 bytes of whole texts.

A byte is removed if a `width`-byte string that covers it also starts in a document
with a smaller id.  The strings are read from the common-prefix interval tree of
enhanced suffix arrays: one tree for each bucket of anchored segments, with maximal
repeats (two or more left symbols) and all their occurrences.  A segment's border
counts as a left symbol of its own, so a repeat longer than a segment comes as a
chain of overlapping groups that the spans join again.
"""

from __future__ import annotations

import hashlib

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grove.llm.common import table
from grove.llm.repeats import Plan, Unit, grouping
from grove.llm.textblock import Block

WIDTH, INNER = 50, 24


def unit(width: int = WIDTH) -> Unit:
    return Unit("byte", width, INNER if width == WIDTH else max(1, (width + 1) // 2))


def repeat_groups(docs: DataFrame, width: int = WIDTH, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """Maximal repeats held by two documents or more: length, n_docs, occurrences (doc_id, byte offset), segment by segment."""
    plan = Plan(docs, unit(width), id_column, text_column)
    return plan.runs(local=False).groupBy("to").applyInArrow(grouping(width), "length long, n_docs long, occurrences array<struct<doc_id: long, start: long>>")


def cut_texts(block: Block, spans: list) -> tuple[list[bytes], list[int]]:
    """What is left of every text, and how many spans went."""
    buf, at = block.buf.tobytes(), block.starts.tolist()
    kept, n_spans = [], []
    for i, found in enumerate(spans):
        text = buf[at[i] : at[i + 1]]
        if found is not None:
            s, e = found[0].tolist(), found[1].tolist()
            text = b"".join([text[a:b] for a, b in zip([0, *e], [*s, len(text)])])
        kept.append(text)
        n_spans.append(0 if found is None else len(found[0]))
    return kept, n_spans


def byte_removals(docs: DataFrame, width: int = WIDTH, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """Per row: doc_id, n_bytes, n_removed, n_spans, kept bytes and their SHA-256."""
    what = unit(width)

    def finish(block: Block, rows: pa.RecordBatch, spans: list) -> pa.RecordBatch:
        kept, n_spans = cut_texts(block, spans)
        return pa.RecordBatch.from_pydict({"doc_id": rows.column("doc_id"), "n_bytes": pa.array(block.lengths, pa.int64()), "n_removed": pa.array(block.lengths - [len(k) for k in kept], pa.int64()), "n_spans": pa.array(n_spans, pa.int64()), "kept": pa.array(kept, pa.binary()), "kept_sha256": pa.array([hashlib.sha256(k).hexdigest() for k in kept], pa.string())})

    return Plan(docs, what, id_column, text_column).apply(finish, "doc_id long, n_bytes long, n_removed long, n_spans long, kept binary, kept_sha256 string")


def op2_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return byte_removals(table(spark, sf_dir, "documents")).drop("kept")


ORACLE_SQL = f"""
WITH d AS (SELECT doc_id, encode(coalesce(text, '')) AS b, octet_length(encode(coalesce(text, ''))) AS n FROM documents),
win AS (SELECT doc_id, i, md5(b[i:i + {WIDTH - 1}]) AS h FROM d, LATERAL (SELECT unnest(range(1, n - {WIDTH - 2})) AS i)),
first AS (SELECT h, min(doc_id) AS m FROM win GROUP BY h),
hit AS (SELECT win.doc_id, win.i FROM win JOIN first USING (h) WHERE win.doc_id > first.m),
edge AS (SELECT doc_id, i, i - lag(i) OVER (PARTITION BY doc_id ORDER BY i) AS step FROM hit),
run AS (SELECT doc_id, i, sum(CASE WHEN step <= {WIDTH} THEN 0 ELSE 1 END) OVER (PARTITION BY doc_id ORDER BY i) AS r FROM edge),
span AS (SELECT doc_id, min(i) AS lo, max(i) + {WIDTH - 1} AS hi FROM run GROUP BY doc_id, r),
gap AS (SELECT doc_id, lo, hi, coalesce(lag(hi) OVER (PARTITION BY doc_id ORDER BY lo), 0) AS before FROM span),
cut AS (SELECT doc_id, count(*) AS spans, sum(hi - lo + 1) AS removed, string_agg(hex(b[before + 1:lo - 1]), '' ORDER BY lo) || any_value(hex(b[last + 1:n])) AS kept
  FROM gap JOIN d USING (doc_id) JOIN (SELECT doc_id, max(hi) AS last FROM span GROUP BY doc_id) USING (doc_id) GROUP BY doc_id)
SELECT doc_id, n::BIGINT AS n_bytes, coalesce(removed, 0)::BIGINT AS n_removed, coalesce(spans, 0)::BIGINT AS n_spans, sha256(CASE WHEN kept IS NULL THEN b ELSE unhex(kept) END) AS kept_sha256
FROM d LEFT JOIN cut USING (doc_id)
"""


def suffix_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: repeated bytes go from the texts; a character that is cut through goes whole, and n_chars follows."""

    def finish(block: Block, rows: pa.RecordBatch, spans: list) -> pa.RecordBatch:
        kept, _ = cut_texts(block, spans)
        return pa.RecordBatch.from_arrays([rows.column("carry"), pa.array([k.decode("utf-8", "ignore") for k in kept], pa.string())], names=["carry", "text"])

    carried = ", ".join(f"`{f.name}`: {f.dataType.simpleString()}" for f in docs.schema if f.name != "text")
    out = Plan(docs, unit(), carry=True).apply(finish, f"carry struct<{carried}>, text string")
    columns = {c: F.col("carry").getField(c) for c in docs.columns if c != "text"} | {"text": F.col("text")}
    if "n_chars" in columns:
        columns["n_chars"] = F.length("text").cast(docs.schema["n_chars"].dataType)
    return out.select(*[columns[c].alias(c) for c in docs.columns])
