"""The queries of this subpackage and their SQL."""

from __future__ import annotations

from . import language_id, language_model, line_dedup, media, mixing, near_duplicates, secrets, sentence_pieces, token_counts, topk

QUERIES = {
    "op1_topk": topk.op1_topk,
    "op2_token_counts": token_counts.op2_token_counts,
    "op3_near_duplicates": near_duplicates.op3_near_duplicates,
    "op4_sentence_pieces": sentence_pieces.op4_sentence_pieces,
    "op5_language_model": language_model.op5_language_model,
    "op6_secrets": secrets.op6_secrets,
    "op7_line_dedup": line_dedup.op7_line_dedup,
    "op8_media": media.op8_media,
    "op9_mixing": mixing.op9_mixing,
    "op10_language_id": language_id.op10_language_id,
}

QUERIES["language_of_pages"] = language_id.language_of_pages

ORACLE = {"op1_topk": topk.ORACLE_SQL, "op7_line_dedup": line_dedup.ORACLE_SQL, "op9_mixing": mixing.ORACLE_SQL}
