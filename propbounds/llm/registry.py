"""Queries of the corpus operators and their DuckDB counterparts."""

from __future__ import annotations

from propbounds.llm import (
    embedding_dedup,
    exact_dedup,
    html_extraction,
    language_id,
    line_dedup,
    lm_scoring,
    mixing,
    ngram_join,
    sentence_pieces,
    token_counts,
)


def queries() -> dict:
    return {
        "op1_mixing": mixing.op1_mixing,
        "op2_language_id": language_id.op2_language_id,
        "op3_lm_scoring": lm_scoring.op3_lm_scoring,
        "op4_token_counts": token_counts.op4_token_counts,
        "op5_sentence_pieces": sentence_pieces.op5_sentence_pieces,
        "op6_exact_dedup": exact_dedup.op6_exact_dedup,
        "op7_line_dedup": line_dedup.op7_line_dedup,
        "op8_html_extraction": html_extraction.op8_html_extraction,
        "op9_embedding_dedup": embedding_dedup.op9_embedding_dedup,
        "op10_ngram_join": ngram_join.op10_ngram_join,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op1_mixing": mixing.OP1_SQL,
        "op6_exact_dedup": exact_dedup.OP6_SQL,
        "op7_line_dedup": line_dedup.OP7_SQL,
        "op9_embedding_dedup": embedding_dedup.OP9_SQL,
        "op10_ngram_join": ngram_join.OP10_SQL,
    }
