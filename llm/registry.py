"""Queries of the corpus operators, with SQL where SQL can express them."""

from __future__ import annotations

from llm import fingerprint_search, html_text, mixing, packing, passages, pii, quality, simhash_dedup, token_counts, warc


def queries() -> dict:
    return {
        "op1_mixing": mixing.query,
        "op2_packing": packing.query,
        "op3_warc": warc.query,
        "op4_token_counts": token_counts.query,
        "op5_simhash_dedup": simhash_dedup.query,
        "op6_quality": quality.query,
        "op7_fingerprints": fingerprint_search.query,
        "op8_html_text": html_text.query,
        "op9_passages": passages.query,
        "op10_pii": pii.query,
    }


def oracle_sql() -> dict[str, str]:
    return {"op3_warc": warc.ORACLE}
