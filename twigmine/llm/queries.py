"""All queries of the subpackage, by name, and the SQL of those that SQL can express."""

from __future__ import annotations

from . import op01_jaccard_join, op02_warc, op03_sentencepiece, op04_decontamination, op05_quality_rules, op06_substring_dedup, op07_sharding, op08_lm_scoring, op09_suffix_dedup, op10_language_id

MODULES = (op01_jaccard_join, op02_warc, op03_sentencepiece, op04_decontamination, op05_quality_rules, op06_substring_dedup, op07_sharding, op08_lm_scoring, op09_suffix_dedup, op10_language_id)


def queries() -> dict:
    return {k: f for m in MODULES for k, f in m.QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {k: s for m in MODULES for k, s in m.SQL.items()}
