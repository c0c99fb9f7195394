"""Queries and DuckDB SQL of this subpackage's operators."""

from __future__ import annotations

from noisyrank.llm import exact_dedup, language_id, line_dedup, mixing, pii, sentencepiece_codec, simhash, token_shards, topk_search, toxicity

QUERIES = {
    "op1_exact_topk": topk_search.op1_exact_topk,
    "op2_line_dedup": line_dedup.op2_line_dedup,
    "op3_token_shards": token_shards.op3_token_shards,
    "op4_mixing": mixing.op4_mixing,
    "op5_exact_dedup": exact_dedup.op5_exact_dedup,
    "op6_toxicity": toxicity.op6_toxicity,
    "op7_sentencepiece": sentencepiece_codec.op7_sentencepiece,
    "op8_language_id": language_id.op8_language_id,
    "op9_pii": pii.op9_pii,
    "op10_simhash_near_dedup": simhash.op10_simhash_near_dedup,
}
ORACLE_SQL = {
    "op1_exact_topk": topk_search.SQL,
    "op2_line_dedup": line_dedup.SQL,
    "op4_mixing": mixing.SQL,
    "op5_exact_dedup": exact_dedup.SQL,
}
