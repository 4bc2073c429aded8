"""Queries of the training-data operators, and their SQL where SQL can express them."""

from __future__ import annotations

from . import bpe, contamination, language, lines, neardup, quality, rules, scoring, secrets, windows

QUERIES = {
    "op1_secret_scan": secrets.op1_secret_scan,
    "op2_quality_classifier": quality.op2_quality_classifier,
    "op3_minhash_near_dedup": neardup.op3_minhash_near_dedup,
    "op4_quality_rules": rules.op4_quality_rules,
    "op5_substring_dedup": windows.op5_substring_dedup,
    "op6_benchmark_decontamination": contamination.op6_benchmark_decontamination,
    "op7_line_dedup": lines.op7_line_dedup,
    "op8_language_id": language.op8_language_id,
    "op9_bpe_encoding": bpe.op9_bpe_encoding,
    "op10_lm_scoring": scoring.op10_lm_scoring,
}
ORACLES: dict[str, str] = {
    "op3_minhash_near_dedup": neardup.ORACLE,
    "op4_quality_rules": rules.ORACLE,
    "op5_substring_dedup": windows.ORACLE,
    "op6_benchmark_decontamination": contamination.ORACLE,
    "op7_line_dedup": lines.ORACLE,
}
