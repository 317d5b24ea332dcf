"""The registered queries of the training-data operators and their DuckDB statements."""

from __future__ import annotations

from . import line_dedup, lm_scoring, media_columns, mixing, ngram_join, packing, pii, quality_rules, token_counts, token_store

_QUERIES = {
    "op1_ngram_jaccard_join": ngram_join.op1_ngram_jaccard_join,
    "op2_quality_rules": quality_rules.op2_quality_rules,
    "op3_pii_surrogates": pii.op3_pii_surrogates,
    "op4_source_mixing": mixing.op4_source_mixing,
    "op5_token_store": token_store.op5_token_store,
    "op6_token_counts": token_counts.op6_token_counts,
    "op7_avi_motion_jpeg": media_columns.op7_avi_motion_jpeg,
    "op8_lm_scoring": lm_scoring.op8_lm_scoring,
    "op9_best_fit_packing": packing.op9_best_fit_packing,
    "op10_line_dedup": line_dedup.op10_line_dedup,
}


def queries() -> dict:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return {**ngram_join.SQL, **quality_rules.SQL, **mixing.SQL, **line_dedup.SQL}
