"""Registered queries of this subpackage and the SQL of those that SQL can express."""

from __future__ import annotations

from revnear.llm import covertree, langid, mixing, packing, quality, quoting, seekable, simhash, topk, toxicity

QUERIES = {
    "op1_mix_sources": mixing.query,
    "op2_token_frames": seekable.query,
    "op3_quality": quality.query,
    "op4_embedding_dedup": covertree.query,
    "op5_topk_products": topk.query,
    "op6_language_id": langid.query,
    "op7_simhash_dedup": simhash.query,
    "op8_pack_sequences": packing.query,
    "op9_toxicity": toxicity.query,
    "op10_chat_format": quoting.query,
    "quoted_talks": quoting.quoted_query,
}

ORACLE_SQL = {"op1_mix_sources": mixing.SQL, "op5_topk_products": topk.SQL, "op10_chat_format": quoting.SQL, "quoted_talks": quoting.QUOTED_SQL}
