"""Queries of the training-data operators and the SQL of those that SQL can express."""

from __future__ import annotations

from adjwalk.llm import decontaminate, html_text, jaccard_join, license_scan, rule_ensemble, source_mix, suffix_dedup, url_filter, vector_search, warc

MODULES = {
    "op1_suffix_dedup": suffix_dedup,
    "op2_warc": warc,
    "op3_vector_search": vector_search,
    "op4_jaccard_join": jaccard_join,
    "op5_license_scan": license_scan,
    "op6_source_mix": source_mix,
    "op7_html_text": html_text,
    "op8_rule_ensemble": rule_ensemble,
    "op9_decontaminate": decontaminate,
    "op10_url_trie": url_filter,
}


def queries() -> dict:
    return {name: module.query for name, module in MODULES.items()}


def oracle_sql() -> dict:
    return {name: module.ORACLE for name, module in MODULES.items() if module.ORACLE}
