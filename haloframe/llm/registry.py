"""Queries of this subpackage, by name, and their DuckDB SQL where SQL can express them."""

from __future__ import annotations

from haloframe.llm import jaccard_join, line_dedup, mixing, packing, quality_rules, substring_dedup, suffix_dedup, topk_search, toxicity, url_filter

QUERIES = {
    "op1_quality_rules": quality_rules.op1_quality_rules,
    "op2_url_filter": url_filter.op2_url_filter,
    "op3_line_dedup": line_dedup.op3_line_dedup,
    "op4_packing": packing.op4_packing,
    "op5_topk_search": topk_search.op5_topk_search,
    "op6_toxicity": toxicity.op6_toxicity,
    "op7_mixing_sources": mixing.op7_mixing_sources,
    "op8_jaccard_join": jaccard_join.op8_jaccard_join,
    "op9_suffix_array_dedup": suffix_dedup.op9_suffix_array_dedup,
    "op10_substring_dedup": substring_dedup.op10_substring_dedup,
}

SQL = {**quality_rules.SQL, **line_dedup.SQL, **url_filter.SQL, **mixing.SQL, **jaccard_join.SQL, **topk_search.SQL}
