"""Queries of the training-data operators, by name."""

from __future__ import annotations

from . import decontaminate, htmltext, langid, lm, mixing, quality, sharding, simhash, toxicity, vectors


def queries() -> dict:
    return {
        "op1_mix": mixing.op1_mix,
        "op2_vectors": vectors.op2_vectors,
        "op3_decontaminate": decontaminate.op3_decontaminate,
        "op4_shard": sharding.op4_shard,
        "op5_htmltext": htmltext.op5_htmltext,
        "op6_lm": lm.op6_lm,
        "op7_simhash": simhash.op7_simhash,
        "op8_langid": langid.op8_langid,
        "op9_toxicity": toxicity.op9_toxicity,
        "op10_quality": quality.op10_quality,
    }


def oracle_sql() -> dict[str, str]:
    return {"op2_vectors": vectors.ORACLE, "op3_decontaminate": decontaminate.ORACLE}
