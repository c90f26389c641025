"""The registered queries of this subpackage and their SQL, where SQL can express them."""

from __future__ import annotations

from . import decontamination, hamming_topk, langid, lm_score, packing, pii, quality, simhash, token_counts, toxicity


def queries() -> dict:
    return {
        "op1_decontamination": decontamination.op1,
        "op2_hamming_topk": hamming_topk.op2,
        "op3_personal_data": pii.op3,
        "op4_token_counts": token_counts.op4,
        "op5_lm_score": lm_score.op5,
        "op6_language": langid.op6,
        "op7_simhash": simhash.op7,
        "op8_toxicity": toxicity.op8,
        "op9_quality": quality.op9,
        "op10_packing": packing.op10,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op1_decontamination": decontamination.OP1_SQL,
        "op2_hamming_topk": hamming_topk.OP2_SQL,
        "op5_lm_score": lm_score.OP5_SQL,
    }
