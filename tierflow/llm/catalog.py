"""Queries of this subpackage and the DuckDB SQL of those that SQL can express."""

from __future__ import annotations

from tierflow.llm import class_lm, decontaminate, exact_dedup, html_extract, mixing, ngram_join, quality, substring_dedup, token_counts, toxicity


def queries() -> dict:
    return {
        "op1_ngram_jaccard_join": ngram_join.op1_ngram_jaccard_join,
        "op2_mix_sources": mixing.op2_mix_sources,
        "op3_decontamination": decontaminate.op3_decontamination,
        "op4_quality_classifier": quality.op4_quality_classifier,
        "op5_substring_dedup": substring_dedup.op5_substring_dedup,
        "op6_class_lm": class_lm.op6_class_lm,
        "op7_token_counts": token_counts.op7_token_counts,
        "op8_toxicity": toxicity.op8_toxicity,
        "op9_html_extraction": html_extract.op9_html_extraction,
        "op10_exact_dedup": exact_dedup.op10_exact_dedup,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op1_ngram_jaccard_join": ngram_join.OP1_SQL,
        "op2_mix_sources": mixing.OP2_SQL,
        "op5_substring_dedup": substring_dedup.OP5_SQL,
        "op10_exact_dedup": exact_dedup.OP10_SQL,
    }
