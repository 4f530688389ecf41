"""Registered queries of the training-data operators and the SQL that checks them."""

from __future__ import annotations

from . import bpe, line_dedup, lm, media, near_dedup, packing, quality, substring_dedup, topk_search, toxicity

QUERIES = {
    "op1_lm_scoring": lm.query,
    "op2_bpe": bpe.query,
    "op3_exact_topk": topk_search.query,
    "op4_media_columns": media.query,
    "op5_toxicity": toxicity.query,
    "op6_substring_dedup": substring_dedup.query,
    "op7_minhash_near_dedup": near_dedup.query,
    "op8_quality_classifier": quality.query,
    "op9_packing": packing.query,
    "op10_line_dedup": line_dedup.query,
}

ORACLE_SQL = {"op3_exact_topk": topk_search.SQL, "op10_line_dedup": line_dedup.SQL}
