"""Queries of the training-data operators and their DuckDB counterparts."""

from __future__ import annotations

from . import decontaminate, language, lines, oracles, packing, private, quality, rules, scoring, setjoin, substrings

QUERIES = {
    "op1_quality_classifier": quality.op1_quality_classifier,
    "op2_packing": packing.op2_packing,
    "op3_jaccard_join": setjoin.op3_jaccard_join,
    "op4_language": language.op4_language,
    "op5_decontamination": decontaminate.op5_decontamination,
    "op6_pii": private.op6_pii,
    "op7_line_dedup": lines.op7_line_dedup,
    "op8_substring_dedup": substrings.op8_substring_dedup,
    "op9_quality_rules": rules.op9_quality_rules,
    "op10_lm_scoring": scoring.op10_lm_scoring,
}

ORACLES: dict[str, str] = {
    "op3_jaccard_join": oracles.JACCARD,
    "op5_decontamination": oracles.DECONTAMINATION,
    "op7_line_dedup": lines.ORACLE,
    "op8_substring_dedup": oracles.SUBSTRINGS,
}
