"""Queries of this subpackage and the SQL that must give the same rows."""

from __future__ import annotations

from patternengine.llm import byte_bpe, chat, dom_model, licences, lm_scoring, quality, quality_sql, sharding, simhash, suffix_dedup, winnowing, winnowing_sql

QUERIES = {
    "op1_attention_lm": lm_scoring.op1,
    "op2_simhash_pivots": simhash.op2,
    "op3_suffix_dedup": suffix_dedup.op3,
    "op4_licence_classifier": licences.op4,
    "op5_byte_bpe": byte_bpe.op5,
    "op6_winnowing": winnowing.op6,
    "op7_label_propagation": sharding.op7,
    "op8_dom_model": dom_model.op8,
    "op9_chat_masks": chat.op9,
    "op10_quality_ledger": quality.op10,
}
ORACLES = {
    "op4_licence_classifier": licences.OP4_SQL,
    "op6_winnowing": winnowing_sql.OP6,
    "op9_chat_masks": chat.OP9_SQL,
    "op10_quality_ledger": quality_sql.OP10,
}
