"""Queries of the training-data operators, and their SQL where SQL can express them."""

from __future__ import annotations

from meshspark.llm import decontaminate, html_text, jaccard_join, language_id, near_vectors, packing, quality, secret_scan, token_file, url_filter

QUERIES = {
    "op1_near_vectors": near_vectors.op1_near_vectors,
    "op10_decontaminate": decontaminate.op10_decontaminate,
    "op2_secret_scan": secret_scan.op2_secret_scan,
    "op3_language_id": language_id.op3_language_id,
    "op4_url_filter": url_filter.op4_url_filter,
    "op5_token_file": token_file.op5_token_file,
    "op6_html_text": html_text.op6_html_text,
    "op7_jaccard_join": jaccard_join.op7_jaccard_join,
    "op8_packing": packing.op8_packing,
    "op9_quality": quality.op9_quality,
}
ORACLE_SQL = {"op4_url_filter": url_filter.ORACLE_SQL}
