"""Queries and oracle SQL of the training-data operators."""

from . import ctw, decontam, html_text, imatch, pii, simhash_bk, spm, suffix_dedup, toxicity, warc

MODULES = (toxicity, pii, decontam, simhash_bk, ctw, suffix_dedup, html_text, warc, imatch, spm)


def queries() -> dict:
    return {k: f for m in MODULES for k, f in m.QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {k: s for m in MODULES for k, s in getattr(m, "ORACLE", {}).items()}
