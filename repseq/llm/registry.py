"""The registered queries of this subpackage and their SQL."""

from __future__ import annotations

from . import audio, chat, embeddings, lm, mixing, packing, sharding, simhash, substring, toxicity


def queries() -> dict:
    return {
        "op1_audio": audio.op1_audio,
        "op2_simhash": simhash.op2_simhash,
        "op3_embeddings": embeddings.op3_embeddings,
        "op4_sharding": sharding.op4_sharding,
        "op5_toxicity": toxicity.op5_toxicity,
        "op6_substring": substring.op6_substring,
        "op7_chat": chat.op7_chat,
        "op8_lm": lm.op8_lm,
        "op9_packing": packing.op9_packing,
        "op10_mixing": mixing.op10_mixing,
    }


def oracle_sql() -> dict[str, str]:
    """Where SQL expresses the operator and is fast enough on whole tables."""
    return {
        "op4_sharding": sharding.op4_sql(),
        "op6_substring": substring.op6_sql(),
        "op7_chat": chat.op7_sql(),
        "op10_mixing": mixing.op10_sql(),
    }
