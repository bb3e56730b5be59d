"""Queries of the training-data operators and their SQL."""

import corpus_pipeline

from . import bpe, exact_dedup, jaccard_join, lm, packing, pii, quality, substring_dedup, topk, toxicity

QUERIES = {
    "op1_top_k": topk.op1_top_k,
    "op2_bpe": bpe.op2_bpe,
    "op3_substring_dedup": substring_dedup.op3_substring_dedup,
    "op4_quality": quality.op4_quality,
    "op5_exact_dedup": exact_dedup.op5_exact_dedup,
    "op6_toxicity": toxicity.op6_toxicity,
    "op7_pii": pii.op7_pii,
    "op8_lm": lm.op8_lm,
    "op9_packing": packing.op9_packing,
    "op10_jaccard_join": jaccard_join.op10_jaccard_join,
    "pipeline": corpus_pipeline.run,
}
SQL = {
    "op1_top_k": topk.SQL,
    "op3_substring_dedup": substring_dedup.SQL,
    "op5_exact_dedup": exact_dedup.SQL,
    "op10_jaccard_join": jaccard_join.SQL,
}
