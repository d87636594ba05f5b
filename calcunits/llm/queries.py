"""Queries of this subpackage and their SQL."""

from __future__ import annotations

from . import bag_minhash, ctw, exact_dedup, fuzzy_lines, language_id, metric_join, packing, pieces, sharding, token_counts

QUERIES = {
    "op1_ctw_score": ctw.op1_ctw_score,
    "op2_token_counts": token_counts.op2_token_counts,
    "op3_bag_minhash": bag_minhash.op3_bag_minhash,
    "op4_sentencepiece": pieces.op4_sentencepiece,
    "op5_exact_dedup": exact_dedup.op5_exact_dedup,
    "op6_fuzzy_lines": fuzzy_lines.op6_fuzzy_lines,
    "op7_metric_join": metric_join.op7_metric_join,
    "op8_best_fit_packing": packing.op8_best_fit_packing,
    "op9_sharding": sharding.op9_sharding,
    "op10_language_id": language_id.op10_language_id,
}
SQL = {"op5_exact_dedup": exact_dedup.SQL, "op7_metric_join": metric_join.SQL}
