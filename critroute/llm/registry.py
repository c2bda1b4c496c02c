"""The queries of this subpackage, and their DuckDB forms where SQL can express them."""

from __future__ import annotations

from . import chat, cover_tree, html_text, language_model, licenses, metric_tree, mixing, near_text, packing, quality

QUERIES = {
    "op1_license_scan": licenses.query,
    "op2_html_main_text": html_text.query,
    "op3_source_mixing": mixing.query,
    "op4_mtree_top_products": metric_tree.query,
    "op5_chat_format": chat.query,
    "op6_minhash_near_dedup": near_text.query,
    "op7_cover_tree_near_dedup": cover_tree.query,
    "op8_best_two_fit_packing": packing.query,
    "op9_subword_quality": quality.query,
    "op10_log_bilinear_scores": language_model.query,
}


def oracle_sql() -> dict[str, str]:
    return {
        "op1_license_scan": licenses.sql(),
    "op3_source_mixing": mixing.sql(),
        "op4_mtree_top_products": metric_tree.sql(),
        "op5_chat_format": chat.sql(),
        "op6_minhash_near_dedup": near_text.sql(),
        "op7_cover_tree_near_dedup": cover_tree.sql(),
    }
