"""Queries of the language-model operators, with SQL where it can express them."""

from __future__ import annotations

from gridsubset.llm import chat, factor_machine, html_tree, jaccard_tree, packing, quality_rules, secret_scan, spaced_seeds, suffix_dedup, toxicity

QUERIES = {
    "op1_chat_snapshots": chat.op1_chat_snapshots,
    "op2_suffix_ranges": suffix_dedup.op2_suffix_ranges,
    "op3_adaptive_quality": quality_rules.op3_adaptive_quality,
    "op4_count_vector_join": jaccard_tree.op4_count_vector_join,
    "op5_positive_unlabelled": toxicity.op5_positive_unlabelled,
    "op6_tree_scoring": html_tree.op6_tree_scoring,
    "op7_factor_machine": factor_machine.op7_factor_machine,
    "op8_linked_secrets": secret_scan.op8_linked_secrets,
    "op9_sum_of_squares": packing.op9_sum_of_squares,
    "op10_spaced_seeds": spaced_seeds.op10_spaced_seeds,
}

ORACLES = {
    "op1_chat_snapshots": chat.ORACLE,
    "op2_suffix_ranges": suffix_dedup.ORACLE,
    "op3_adaptive_quality": quality_rules.ORACLE,
    "op4_count_vector_join": jaccard_tree.ORACLE,
    "op8_linked_secrets": secret_scan.ORACLE,
    "op10_spaced_seeds": spaced_seeds.ORACLE,
}
