"""Queries of this subpackage and their SQL, by the name they are registered under."""

from rulestep.llm import bpe, decontaminate, language_id, line_dedup, media, ngram_join, secret_scan, suffix_dedup, unit_dedup, url_filter

_MODULES = {
    "op1_language_id": language_id,
    "op2_decontaminate": decontaminate,
    "op3_url_filter": url_filter,
    "op4_line_dedup": line_dedup,
    "op5_bpe": bpe,
    "op6_media": media,
    "op7_substring_dedup": unit_dedup,
    "op8_suffix_array_dedup": suffix_dedup,
    "op9_secret_scan": secret_scan,
    "op10_ngram_join": ngram_join,
}


def queries() -> dict:
    return {name: m.query for name, m in _MODULES.items()}


def oracle_sql() -> dict[str, str]:
    return {name: m.ORACLE for name, m in _MODULES.items() if hasattr(m, "ORACLE")}
