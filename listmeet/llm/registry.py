"""Queries and SQL of this subpackage."""

from __future__ import annotations

from . import additive, blockmax, bpe, chat, chunking, fixity, mixing, repeats, simhash, toxicity

QUERIES = {
    "op2_merkle_audit": fixity.op2_merkle_audit,
    "op4_suffix_array_dedup": repeats.op4_suffix_array_dedup,
    "op5_fingerprint_chat": chat.op5_fingerprint_chat,
    "op6_splitting_tree_mix": mixing.op6_splitting_tree_mix,
    "op1_subsequence_toxicity": toxicity.op1_subsequence_toxicity,
    "op3_transducer_bpe": bpe.op3_transducer_bpe,
    "op7_gear_chunks": chunking.op7_gear_chunks,
    "op8_additive_neighbours": additive.op8_additive_neighbours,
    "op9_simhash_near_dedup": simhash.op9_simhash_near_dedup,
    "op10_block_max_top_k": blockmax.op10_block_max_top_k,
}
ORACLES: dict[str, str] = {
    "op2_merkle_audit": fixity.OP2_SQL,
    "op5_fingerprint_chat": chat.OP5_SQL,
    "op6_splitting_tree_mix": mixing.OP6_SQL,
    "op10_block_max_top_k": blockmax.OP10_SQL,
}
