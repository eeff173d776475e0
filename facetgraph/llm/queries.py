"""The operators' queries over the given tables, and their SQL where SQL can express them."""

from __future__ import annotations

from . import license_scan, line_dedup, mixing, near_dup, packing, suffix_dedup, toxicity, url_filter, vector_search

QUERIES = {
    "op1_url_filter": url_filter.op1_url_filter,
    "op2_ngram_jaccard": near_dup.op2_ngram_jaccard,
    "op3_best_fit_packing": packing.op3_pack,
    "op4_toxicity": toxicity.op4_toxicity,
    "op5_line_dedup": line_dedup.op5_line_dedup,
    "op6_nearest_neighbours": vector_search.op6_nearest,
    "op7_mix_sources": mixing.op7_mix_sources,
    "op8_license_scan": license_scan.op8_license_scan,
    "op9_top_k_products": vector_search.op9_top_products,
    "op10_suffix_dedup": suffix_dedup.op10_suffix_dedup,
}
SQL = {
    "op1_url_filter": url_filter.sql(),
    "op5_line_dedup": line_dedup.SQL,
    "op6_nearest_neighbours": vector_search.SQL6,
    "op8_license_scan": license_scan.SQL,
    "op9_top_k_products": vector_search.SQL9,
}
