"""Queries of the training-data operators by name, and the SQL where DuckDB can say the same."""

from __future__ import annotations

from . import decontaminate, fingerprint, quality, secret_scan, sentencepiece_codec, simhash_dedup, substring_dedup, suffix_dedup, token_count, toxicity

QUERIES = {
    "op1_toxicity": toxicity.op1_toxicity,
    "op2_sentencepiece": sentencepiece_codec.op2_sentencepiece,
    "op3_token_counts": token_count.op3_token_counts,
    "op4_quality": quality.op4_quality,
    "op5_suffix_dedup": suffix_dedup.op5_suffix_dedup,
    "op6_simhash": simhash_dedup.op6_simhash,
    "op7_decontamination": decontaminate.op7_decontamination,
    "op8_secret_scan": secret_scan.op8_secret_scan,
    "op9_substring_dedup": substring_dedup.op9_substring_dedup,
    "op10_fingerprint": fingerprint.op10_fingerprint,
}

ORACLE_SQL: dict[str, str] = {
    "op5_suffix_dedup": suffix_dedup.OP5_SQL,
    "op7_decontamination": decontaminate.OP7_SQL,
    "op9_substring_dedup": substring_dedup.OP9_SQL,
}
