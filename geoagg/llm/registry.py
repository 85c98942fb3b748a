"""Queries of the subpackage and, where SQL can express them, their DuckDB statements."""

from __future__ import annotations

from geoagg.llm import decontamination, exact_dedup, html_extraction, ngram_join, packing, pii, statements, substring_dedup, suffix_dedup, toxicity, url_filters

QUERIES = {
    "op1_ngram_jaccard_join": ngram_join.op1_ngram_jaccard_join,
    "op2_exact_dedup": exact_dedup.op2_exact_dedup,
    "op3_substring_dedup": substring_dedup.op3_substring_dedup,
    "op4_html_extraction": html_extraction.op4_html_extraction,
    "op5_url_filters": url_filters.op5_url_filters,
    "op6_benchmark_decontamination": decontamination.op6_benchmark_decontamination,
    "op7_toxicity": toxicity.op7_toxicity,
    "op8_suffix_array_dedup": suffix_dedup.op8_suffix_array_dedup,
    "op9_pii": pii.op9_pii,
    "op10_best_fit_packing": packing.op10_best_fit_packing,
    "pii_base_columns": pii.base_columns,
}

ORACLES = {
    "op1_ngram_jaccard_join": statements.NGRAM_JOIN,
    "op2_exact_dedup": exact_dedup.ORACLE,
    "op3_substring_dedup": statements.SUBSTRING_DEDUP,
    "op5_url_filters": url_filters.ORACLE,
    "op6_benchmark_decontamination": statements.DECONTAMINATION,
    "op8_suffix_array_dedup": statements.SUFFIX_DEDUP,
    "pii_base_columns": statements.PII_BASE,
}
