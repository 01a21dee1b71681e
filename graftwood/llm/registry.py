"""Queries of the text operators, by name, and their SQL where SQL can express them."""

from __future__ import annotations

from . import bpe, mixing, neardup, personal, quality, substrings, suffixes, tokenfile, topk, urls

QUERIES = {
    "op1_pareto_mix": mixing.op1_pareto_mix,
    "op2_near_duplicates": neardup.op2_near_duplicates,
    "op3_suffixes": suffixes.op3_suffixes,
    "op4_quality": quality.op4_quality,
    "op5_top_k": topk.op5_top_k,
    "op6_substrings": substrings.op6_substrings,
    "op7_token_files": tokenfile.op7_token_files,
    "op8_byte_bpe": bpe.op8_byte_bpe,
    "op9_url_filters": urls.op9_url_filters,
    "op10_personal_data": personal.op10_personal_data,
}
SQL = {
    "op1_pareto_mix": mixing.SQL,
    "op2_near_duplicates": neardup.SQL,
    "op4_quality": quality.SQL,
    "op5_top_k": topk.SQL,
    "op6_substrings": substrings.SQL,
}
