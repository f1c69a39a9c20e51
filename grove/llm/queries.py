"""Queries of this subpackage, their DuckDB texts, and which operator each applies."""

from __future__ import annotations

from grove.llm import decontaminate, language_id, near_dedup, packing, pii, quality_classifier, quality_rules, sharding, url_filters, warc

QUERIES = {
    "op1_quality_rules": quality_rules.op1_quality_rules,
    "op2_near_dedup": near_dedup.op2_near_dedup,
    "op3_url_filters": url_filters.op3_url_filters,
    "op4_packing": packing.op4_packing,
    "op5_language_id": language_id.op5_language_id,
    "op6_sharding": sharding.op6_sharding,
    "op7_pii": pii.op7_pii,
    "op8_warc": warc.op8_warc,
    "op9_decontamination": decontaminate.op9_decontamination,
    "op10_quality_classifier": quality_classifier.op10_quality_classifier,
}

ORACLE_SQL = {
    "op1_quality_rules": quality_rules.OP1_SQL,
    "op3_url_filters": url_filters.OP3_SQL,
    "op9_decontamination": decontaminate.OP9_SQL,
}
