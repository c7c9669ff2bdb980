"""Queries and oracle SQL of this subpackage."""

from __future__ import annotations

from . import context_hash, decontaminate, language_id, line_dedup, mixing, pii, sharding, simhash, substring_dedup, token_count


def queries() -> dict:
    return {
        "op1_mixing": mixing.op1_mixing,
        "op2_token_counts": token_count.op2_token_counts,
        "op3_substring_dedup": substring_dedup.op3_substring_dedup,
        "op4_decontamination": decontaminate.op4_decontamination,
        "op5_sharding": sharding.op5_sharding,
        "op6_line_dedup": line_dedup.op6_line_dedup,
        "op7_context_hash": context_hash.op7_context_hash,
        "op8_simhash": simhash.op8_simhash,
        "op9_pii": pii.op9_pii,
        "op10_language_id": language_id.op10_language_id,
    }


def oracle_sql() -> dict[str, str]:
    return {"op6_line_dedup": line_dedup.OP6_SQL}
