"""The corpus queries by name, and the DuckDB SQL of those that SQL can express."""

from __future__ import annotations

from fdscope.llm import chat_format, lattice_sampling, packing, pairwise_quality, quality_rules, simhash_ball, slot_sharding, suffix_dedup, telephony, token_counts

QUERIES = {
    "op1_lattice_sampling": lattice_sampling.query,
    "op2_telephony_media": telephony.query,
    "op3_power_of_two_packing": packing.query,
    "op4_chat_event_fold": chat_format.query,
    "op5_resync_token_counts": token_counts.query,
    "op6_decision_list_rules": quality_rules.query,
    "op7_suffix_array_dedup": suffix_dedup.query,
    "op8_virtual_slot_shards": slot_sharding.query,
    "op9_pairwise_quality": pairwise_quality.query,
    "op10_simhash_ball": simhash_ball.query,
}

SQL = {"op4_chat_event_fold": chat_format.SQL}
