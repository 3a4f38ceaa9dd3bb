"""Queries and oracle SQL of the training-data operators."""

from __future__ import annotations

from . import chat, decontamination, embedding_dedup, line_dedup, mixing, near_dedup, pii, token_output, toxicity, url_filter

_QUERIES = {
    "op1_token_output": token_output.op1_token_output,
    "op3_chat": chat.op3_chat,
    "op5_pii": pii.op5_pii,
    "op6_url_filter": url_filter.op6_url_filter,
    "op8_mixing": mixing.op8_mixing,
    "op4_toxicity": toxicity.op4_toxicity,
    "op2_decontamination": decontamination.op2_decontamination,
    "op7_near_dedup": near_dedup.op7_near_dedup,
    "op9_line_dedup": line_dedup.op9_line_dedup,
    "op10_embedding_dedup": embedding_dedup.op10_embedding_dedup,
}
_SQL = {
    "op3_chat": chat.OP3_SQL,
    "op6_url_filter": url_filter.OP6_SQL,
    "op2_decontamination": decontamination.OP2_SQL,
    "op7_near_dedup": near_dedup.OP7_SQL,
    "op9_line_dedup": line_dedup.OP9_SQL,
    "op10_embedding_dedup": embedding_dedup.OP10_SQL,
}


def queries() -> dict:
    return dict(_QUERIES)


def oracle_sql() -> dict:
    return dict(_SQL)
