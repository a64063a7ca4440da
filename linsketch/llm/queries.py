"""The registered queries of this subpackage and their SQL."""

from __future__ import annotations

from . import decontamination, language_id, lm_scoring, ngram_jaccard, pii, sentencepiece_codec, substring_dedup, token_counts, topk_search, toxicity

QUERIES = {
    "op1_ngram_jaccard_join": ngram_jaccard.op1_ngram_jaccard_join,
    "op2_lm_scoring": lm_scoring.op2_lm_scoring,
    "op3_toxicity": toxicity.op3_toxicity,
    "op4_substring_dedup": substring_dedup.op4_substring_dedup,
    "op5_decontamination": decontamination.op5_decontamination,
    "op6_pii": pii.op6_pii,
    "op7_token_counts": token_counts.op7_token_counts,
    "op8_language_id": language_id.op8_language_id,
    "op9_topk_search": topk_search.op9_topk_search,
    "op10_sentencepiece": sentencepiece_codec.op10_sentencepiece,
}

ORACLES = {
    "op1_ngram_jaccard_join": ngram_jaccard.OP1_SQL,
    "op4_substring_dedup": substring_dedup.OP4_SQL,
    "op9_topk_search": topk_search.OP9_SQL,
}
