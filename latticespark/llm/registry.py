"""Queries of the training-data operators and their SQL."""

from __future__ import annotations

from latticespark.llm import op1_quality, op2_exact_dedup, op3_edit_counts, op4_balltree, op5_passages, op6_bpe, op7_minhash, op8_toxicity, op9_mixing, op10_chat

QUERIES = {
    "op1_quality": op1_quality.query,
    "op2_exact_dedup": op2_exact_dedup.query,
    "op3_edit_counts": op3_edit_counts.query,
    "op4_balltree": op4_balltree.query,
    "op5_passages": op5_passages.query,
    "op6_bpe": op6_bpe.query,
    "op7_minhash": op7_minhash.query,
    "op8_toxicity": op8_toxicity.query,
    "op9_mixing": op9_mixing.query,
    "op10_chat": op10_chat.query,
}
SQL = {"op2_exact_dedup": op2_exact_dedup.SQL, "op4_balltree": op4_balltree.SQL}
