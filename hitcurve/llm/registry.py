"""Queries of the corpus operators and their SQL."""

from __future__ import annotations

from hitcurve.llm import bpe, context_mixing, decontamination, html_text, importance, quality_rules, secrets, simhash, substring_dedup, warc

QUERIES = {
    "op1_html_text": html_text.query,
    "op2_secrets": secrets.query,
    "op3_substring_dedup": substring_dedup.query,
    "op4_warc": warc.query,
    "op5_context_mixing": context_mixing.query,
    "op6_bpe": bpe.query,
    "op7_importance": importance.query,
    "op8_decontamination": decontamination.query,
    "op9_simhash": simhash.query,
    "op10_quality_rules": quality_rules.query,
    "rule_ablation": quality_rules.ablation_query,
}
ORACLES = {
    "op4_warc": warc.ORACLE,
    "op3_substring_dedup": substring_dedup.ORACLE,
    "op10_quality_rules": quality_rules.ORACLE,
    "rule_ablation": quality_rules.ABLATION_ORACLE,
}


def queries() -> dict:
    return dict(QUERIES)


def oracle_sql() -> dict:
    return dict(ORACLES)
