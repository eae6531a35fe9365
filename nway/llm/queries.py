"""Queries and oracle SQL of the training-data operators."""

from __future__ import annotations

from nway.llm import decontaminate, fingerprint_log, html_template, jaccard_join, mixing, quality_rules, secret_scan, suffix_buckets, suffix_tree_lm, token_counts

QUERIES = {
    "op1_decontamination": decontaminate.op1_decontamination,
    "op2_jaccard_join": jaccard_join.op2_jaccard_join,
    "op3_quality_rules": quality_rules.op3_quality_rules,
    "op4_substring_dedup": fingerprint_log.op4_substring_dedup,
    "op5_suffix_dedup": suffix_buckets.op5_suffix_dedup,
    "op6_secret_scan": secret_scan.op6_secret_scan,
    "op7_mixing": mixing.op7_mixing,
    "op8_html_extraction": html_template.op8_html_extraction,
    "op9_token_counts": token_counts.op9_token_counts,
    "op10_suffix_tree_scores": suffix_tree_lm.op10_suffix_tree_scores,
}
ORACLES = {
    "op2_jaccard_join": jaccard_join.SQL,
    "op3_quality_rules": quality_rules.SQL,
    "op4_substring_dedup": fingerprint_log.SQL,
    "op6_secret_scan": secret_scan.SQL,
    "op7_mixing": mixing.SQL,
}
