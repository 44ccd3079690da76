"""Queries of this subpackage and their SQL, for ``__spark_entry__``."""

from __future__ import annotations

from profilespark.llm import bpe, chat, exact_dedup, line_dedup, mixing, simhash, suffix, topk, toxicity, url_filter

QUERIES = {
    "op1_simhash": simhash.op1_simhash,
    "op2_mix": mixing.op2_mix,
    "op3_bpe": bpe.op3_bpe,
    "op4_line_dedup": line_dedup.op4_line_dedup,
    "op5_chat": chat.op5_chat,
    "op6_url_filter": url_filter.op6_url_filter,
    "op7_toxicity": toxicity.op7_toxicity,
    "op8_exact_dedup": exact_dedup.op8_exact_dedup,
    "op9_suffix": suffix.op9_suffix,
    "op10_topk": topk.op10_topk,
}

ORACLES = {
    "op2_mix": mixing.OP2_SQL,
    "op4_line_dedup": line_dedup.OP4_SQL,
    "op5_chat": chat.OP5_SQL,
    "op6_url_filter": url_filter.OP6_SQL,
    "op8_exact_dedup": exact_dedup.OP8_SQL,
    "op10_topk": topk.OP10_SQL,
}
