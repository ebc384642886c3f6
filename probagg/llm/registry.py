"""The corpus operators' queries and oracles, by name."""

from __future__ import annotations

from probagg.llm import decontamination, html_extraction, language_crf, line_dedup, piece_encoding, quality_rules, secret_scan, simhash_dedup, suffix_dedup, token_binary


def queries() -> dict:
    return {
        "op1_line_dedup": line_dedup.query,
        "op2_suffix_dedup": suffix_dedup.query,
        "op3_decontamination": decontamination.query,
        "op4_token_binary": token_binary.query,
        "op5_quality_rules": quality_rules.query,
        "op6_language_crf": language_crf.query,
        "op7_piece_encoding": piece_encoding.query,
        "op8_simhash_dedup": simhash_dedup.query,
        "op9_secret_scan": secret_scan.query,
        "op10_html_extraction": html_extraction.query,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op1_line_dedup": line_dedup.ORACLE,
        "op5_quality_rules": quality_rules.ORACLE.replace("{docs}", "documents"),
    }
