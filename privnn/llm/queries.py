"""Queries of this subpackage, by name, and the SQL of those that SQL can express."""

from __future__ import annotations

from . import chat_format, decontamination, embedding_dedup, packing, quality_classifier, sharding, simhash_dedup, substring_dedup, suffix_dedup, url_filter

QUERIES = {
    "op1_suffix_dedup": suffix_dedup.query,
    "op2_simhash_dedup": simhash_dedup.query,
    "op3_best_fit_packing": packing.query,
    "op4_decontamination": decontamination.query,
    "op5_embedding_dedup": embedding_dedup.query,
    "op6_url_filter": url_filter.query,
    "op7_substring_dedup": substring_dedup.query,
    "op8_sharding": sharding.query,
    "op9_chat_format": chat_format.query,
    "op10_quality_classifier": quality_classifier.query,
}
ORACLES: dict[str, str] = {"op7_substring_dedup": substring_dedup.ORACLE}
