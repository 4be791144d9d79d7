"""Queries of the corpus operators, and the SQL that some of them have."""

from __future__ import annotations

from grove.llm import jaccard_join, media, mixing, piece_encoding, quality_classifier, quality_rules, substring_dedup, suffix_dedup, token_counts, url_filters

QUERIES = {
    "op1_substring_dedup": substring_dedup.op1_substring_dedup,
    "op2_suffix_dedup": suffix_dedup.op2_suffix_dedup,
    "op3_media_columns": media.op3_media_columns,
    "op4_quality_rules": quality_rules.op4_quality_rules,
    "op5_quality_classifier": quality_classifier.op5_quality_classifier,
    "op6_piece_encoding": piece_encoding.op6_piece_encoding,
    "op7_jaccard_join": jaccard_join.op7_jaccard_join,
    "op8_token_counts": token_counts.op8_token_counts,
    "op9_url_filters": url_filters.op9_url_filters,
    "op10_source_mixing": mixing.op10_source_mixing,
}

ORACLES = {
    "op1_substring_dedup": substring_dedup.ORACLE_SQL,
    "op2_suffix_dedup": suffix_dedup.ORACLE_SQL,
    "op3_media_columns": media.ORACLE_SQL,
    "op7_jaccard_join": jaccard_join.ORACLE_SQL,
    "op9_url_filters": url_filters.ORACLE_SQL,
    "op10_source_mixing": mixing.ORACLE_SQL,
}
