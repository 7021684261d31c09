"""Queries and SQL of this subpackage, by name."""

from __future__ import annotations

from anglestream.llm import bpe_trie, chat_format, image_copies, importance_resampling, line_dedup, near_dedup, packing, quality_rules, substring_dedup, toxicity

QUERIES = {
    "op1_image_copies": image_copies.op1,
    "op2_chat_format": chat_format.op2,
    "op3_bpe_trie": bpe_trie.op3,
    "op4_substring_dedup": substring_dedup.op4,
    "op5_packing": packing.op5,
    "op6_toxicity": toxicity.op6,
    "op7_importance_resampling": importance_resampling.op7,
    "op8_quality_rules": quality_rules.op8,
    "op9_near_dedup": near_dedup.op9,
    "op10_line_dedup": line_dedup.op10,
}

ORACLE_SQL = {
    "op2_chat_format": chat_format.OP2_SQL,
    "op4_substring_dedup": substring_dedup.OP4_SQL,
    "op9_near_dedup": near_dedup.OP9_SQL,
    "op10_line_dedup": line_dedup.OP10_SQL,
}
