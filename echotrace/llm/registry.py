"""The queries of this subpackage and their SQL."""

from __future__ import annotations

from . import bpe, minhash, mixing, quality, rules, substrings, token_counts, token_files, topk, toxicity

QUERIES = {
    "op1_substrings": substrings.op1_substrings,
    "op2_token_files": token_files.op2_token_files,
    "op3_byte_bpe": bpe.op3_byte_bpe,
    "op4_toxicity": toxicity.op4_toxicity,
    "op5_quality": quality.op5_quality,
    "op6_mix_sources": mixing.op6_mix_sources,
    "op7_minhash": minhash.op7_minhash,
    "op8_quality_rules": rules.op8_quality_rules,
    "op9_top_k": topk.op9_top_k,
    "op10_token_counts": token_counts.op10_token_counts,
}
SQL = {**mixing.SQL, **rules.SQL, **topk.SQL}
