"""The subpackage's driver queries and their SQL."""

from __future__ import annotations

from . import chat, decontaminate, langid, mixing, pii, quality, secrets, sharding, simhash, wordpiece

QUERIES = {
    "op1_pii": pii.op1_pii,
    "op2_mixing": mixing.op2_mixing,
    "op3_token_counts": wordpiece.op3_token_counts,
    "op4_quality_rules": quality.op4_quality_rules,
    "op5_chat_format": chat.op5_chat_format,
    "op6_simhash_near_dedup": simhash.op6_simhash_near_dedup,
    "op7_sharding": sharding.op7_sharding,
    "op8_language_id": langid.op8_language_id,
    "op9_secrets": secrets.op9_secrets,
    "op10_decontamination": decontaminate.op10_decontamination,
}

ORACLES = {"op4_quality_rules": quality.OP4_SQL, "op5_chat_format": chat.OP5_SQL, "op9_secrets": secrets.OP9_SQL}
