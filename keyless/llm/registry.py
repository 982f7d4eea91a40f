"""Queries of this subpackage, by name, and their SQL."""

from __future__ import annotations

from . import exact_dedup, language, mixing, packing, pii, quality, repeats, sharding, shingle_join, templates

QUERIES = {
    "op1_robust_outliers": quality.op1_robust_outliers,
    "op2_bootstrapped_patterns": pii.op2_bootstrapped_patterns,
    "op3_multi_order_join": shingle_join.op3_multi_order_join,
    "op4_two_pass_shuffle": sharding.op4_two_pass_shuffle,
    "op5_perfect_hash_dedup": exact_dedup.op5_perfect_hash_dedup,
    "op6_equivalence_classes": templates.op6_equivalence_classes,
    "op7_best_two_fit": packing.op7_best_two_fit,
    "op8_entropy_balancing": mixing.op8_entropy_balancing,
    "op9_bucket_pointer_repeats": repeats.op9_bucket_pointer_repeats,
    "op10_mixture_language": language.op10_mixture_language,
}
ORACLE_SQL = {"op5_perfect_hash_dedup": exact_dedup.OP5_SQL}
