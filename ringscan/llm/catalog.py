"""Queries and SQL of the corpus operators."""

from __future__ import annotations

from . import decontaminate, licenses, neardup, packing, pages, quality, substrings, tokens, toxicity, wordpiece

QUERIES = {
    "op1_substring_dedup": substrings.op1_substring_dedup,
    "op2_token_shards": tokens.op2_token_shards,
    "op3_decontaminate": decontaminate.op3_decontaminate,
    "op4_packing": packing.op4_packing,
    "op5_licenses": licenses.op5_licenses,
    "op6_minmax_neardup": neardup.op6_minmax_neardup,
    "op7_token_counts": wordpiece.op7_token_counts,
    "op8_toxicity": toxicity.op8_toxicity,
    "op9_page_text": pages.op9_page_text,
    "op10_quality": quality.op10_quality,
}

ORACLES = {
    "op1_substring_dedup": substrings.ORACLE,
    "op3_decontaminate": decontaminate.ORACLE,
    "op6_minmax_neardup": neardup.ORACLE,
}
