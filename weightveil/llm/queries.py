"""Queries of the training-data operators, and the SQL that checks them where SQL can say the same."""

from __future__ import annotations

from . import bpe_tree, decontamination, edit_counts, jaccard_join, quality_votes, recurrent_lm, secret_scan, sharding, substring_dedup, telephony

QUERIES = {
    "op10_benchmark_decontamination": decontamination.op10,
    "op9_byte_bpe": bpe_tree.op9,
    "op6_edit_aware_counts": edit_counts.op6,
    "op7_substring_dedup": substring_dedup.op7,
    "op4_ngram_jaccard_join": jaccard_join.op4,
    "op5_quality_votes": quality_votes.op5,
    "op2_telephony_media": telephony.op2,
    "op3_hash_tree_sharding": sharding.op3,
    "op8_recurrent_lm": recurrent_lm.op8,
    "op1_secret_scan": secret_scan.op1,
}
ORACLES = {
    "op10_benchmark_decontamination": decontamination.ORACLE,
    "op7_substring_dedup": substring_dedup.ORACLE,
    "op4_ngram_jaccard_join": jaccard_join.ORACLE,
}
