"""Corpus cleaning pipeline: each stage is one operator of grove.llm, written as Parquet and read again by the next."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from grove.llm.common import stored, table
from grove.llm.jaccard_join import near_duplicate_stage
from grove.llm.mixing import mixing_stage
from grove.llm.piece_encoding import encoding_stage
from grove.llm.quality_rules import quality_stage
from grove.llm.suffix_dedup import suffix_stage

STAGES = [
    ("quality rules", quality_stage),
    ("n-gram Jaccard join", near_duplicate_stage),
    ("suffix-array dedup", suffix_stage),
    ("mixing to target weights", mixing_stage),
    ("SentencePiece encoding", encoding_stage),
]

#: Log-likelihood ratios, sketches and best paths have no SQL form; tests/llm holds each stage against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for position, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if position + 1 < len(STAGES):
            docs = stored(docs)
    return docs
