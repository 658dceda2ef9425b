"""The queries of this subpackage and their SQL, by name."""

from __future__ import annotations

from privcube.llm import bpe, chat, decontamination, ngram_join, pii, quality_model, quality_rules, secret_scan, token_counts, toxicity

QUERIES = {
    "op1_quality_rules": quality_rules.op1_quality_rules,
    "op2_quality_model": quality_model.op2_quality_model,
    "op3_byte_bpe": bpe.op3_byte_bpe,
    "op4_secret_scan": secret_scan.op4_secret_scan,
    "op5_token_counts": token_counts.op5_token_counts,
    "op6_ngram_join": ngram_join.op6_ngram_join,
    "op7_toxicity": toxicity.op7_toxicity,
    "op8_pii": pii.op8_pii,
    "op9_decontamination": decontamination.op9_decontamination,
    "op10_chat_formatting": chat.op10_chat_formatting,
}
ORACLES: dict[str, str] = {"op1_quality_rules": quality_rules.OP1_SQL, "op4_secret_scan": secret_scan.OP4_SQL, "op10_chat_formatting": chat.OP10_SQL}
