"""The operators' queries, one per operator, and their SQL where SQL can express them."""

from __future__ import annotations

from motifloom.llm import decontamination, exact_dedup, language_id, line_dedup, packing, pii, simhash_dedup, substring_dedup, suffix_tree_lm, token_counts

QUERIES = {
    "op4_token_counts": token_counts.op4_token_counts,
    "op8_pii": pii.op8_pii,
    "op6_line_dedup": line_dedup.op6_line_dedup,
    "op1_decontamination": decontamination.op1_decontamination,
    "op3_suffix_tree_lm": suffix_tree_lm.op3_suffix_tree_lm,
    "op5_language_id": language_id.op5_language_id,
    "op9_substring_dedup": substring_dedup.op9_substring_dedup,
    "op7_simhash_dedup": simhash_dedup.op7_simhash_dedup,
    "op2_packing": packing.op2_packing,
    "op10_exact_dedup": exact_dedup.op10_exact_dedup,
}

ORACLES = {
    "op10_exact_dedup": exact_dedup.SQL,
    "op9_substring_dedup": substring_dedup.SQL,
}
