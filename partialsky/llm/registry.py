"""The queries of this subpackage and their SQL."""

from __future__ import annotations

from partialsky.llm import classifier, licences, media, mixing, near_dedup, packing, quality_rules, revisits, suffix_tree, token_trees

QUERIES = {
    "op3_revisits": revisits.op3_revisits,
    "op4_token_counts": token_trees.op4_token_counts,
    "op1_licences": licences.op1_licences,
    "op2_quality": classifier.op2_quality,
    "op8_media": media.op8_media,
    "op5_mixing": mixing.op5_mixing,
    "op7_packing": packing.op7_packing,
    "op6_suffix_tree": suffix_tree.op6_suffix_tree,
    "op10_near_dedup": near_dedup.op10_near_dedup,
    "op9_quality_rules": quality_rules.op9_quality_rules,
}
SQL = {
    "op3_revisits": revisits.SQL,
    "op1_licences": licences.SQL,
    "op5_mixing": mixing.SQL,
    "op9_quality_rules": quality_rules.SQL,
}
