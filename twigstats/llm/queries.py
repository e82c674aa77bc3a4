"""The queries of this subpackage, opN_<name>, and their DuckDB SQL where SQL can express them on whole tables."""

from __future__ import annotations

from . import bpe, chat, langid, lm_score, mixing, mtree, quality, sharding, simhash, urls

QUERIES = {
    "op1_bpe_round_trip": bpe.query,
    "op2_backoff_scores": lm_score.query,
    "op3_tool_call_links": chat.query,
    "op4_quality_ledger": quality.query,
    "op5_url_filter": urls.query,
    "op6_language_id": langid.query,
    "op7_simhash_balls": simhash.query,
    "op8_mtree_top_k": mtree.query,
    "op9_interleaved_shards": sharding.query,
    "op10_source_mix": mixing.query,
    "tool_call_chains": chat.chains_query,
    "quality_rule_ablations": quality.ablation_query,
}

SQL = {"op2_backoff_scores": lm_score.SQL, "op3_tool_call_links": chat.SQL, "op4_quality_ledger": quality.SQL, "op8_mtree_top_k": mtree.SQL, "op10_source_mix": mixing.SQL, "tool_call_chains": chat.CHAINS_SQL, "quality_rule_ablations": quality.ABLATION_SQL}
