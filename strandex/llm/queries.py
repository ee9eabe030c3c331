"""The corpus queries and their SQL, for the entry module."""

from __future__ import annotations

from strandex.llm import chat, decontam, mixing, near_dedup, pii, quality_classifier, quality_rules, secrets_crf, substring_dedup, token_counts

QUERIES = {
    "op1_chat_format": chat.op1_chat_format,
    "op2_pii": pii.op2_pii,
    "op3_near_dedup": near_dedup.op3_near_dedup,
    "op4_quality_rules": quality_rules.op4_quality_rules,
    "op5_decontamination": decontam.op5_decontamination,
    "op6_secret_scan": secrets_crf.op6_secret_scan,
    "op7_token_counts": token_counts.op7_token_counts,
    "op8_substring_dedup": substring_dedup.op8_substring_dedup,
    "op9_quality_classifier": quality_classifier.op9_quality_classifier,
    "op10_mixing": mixing.op10_mixing,
}

ORACLE_SQL = {
    "op1_chat_format": chat.OP1_SQL,
    "op4_quality_rules": quality_rules.OP4_SQL,
    "op8_substring_dedup": substring_dedup.OP8_SQL,
}
