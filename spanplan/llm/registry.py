"""The training-data queries by name, and their SQL twins."""

from __future__ import annotations

from . import chat, mixture, pieces, pii, quality, repeats, setsketch, shards, vectors


def queries() -> dict:
    return {
        "op1_chat_formatting": chat.op1_chat_formatting,
        "op2_piece_codec": pieces.op2_piece_codec,
        "op3_quality": quality.op3_quality,
        "op4_lpt_shards": shards.op4_lpt_shards,
        "op5_box_tree_search": vectors.op5_box_tree_search,
        "op6_pii": pii.op6_pii,
        "op7_suffix_repeats": repeats.op7_suffix_repeats,
        "op8_setsketch": setsketch.op8_setsketch,
        "op9_source_mixture": mixture.op9_source_mixture,
        "op10_pivot_range_join": vectors.op10_pivot_range_join,
    }


def oracle_sql() -> dict:
    return {"op1_chat_formatting": chat.OP1_SQL, "op5_box_tree_search": vectors.OP5_SQL, "op8_setsketch": setsketch.OP8_SQL, "op10_pivot_range_join": vectors.OP10_SQL}
