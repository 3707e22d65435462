"""Queries and SQL of the corpus operators."""

from . import decontaminate, exact_topk, jaccard, language_id, mixing, pii, quality, suffix_dedup, token_files, url_rules

QUERIES = {
    "op1_language_id": language_id.op1_language_id,
    "op2_suffix_dedup": suffix_dedup.op2_suffix_dedup,
    "op3_quality": quality.op3_quality,
    "op4_jaccard_join": jaccard.op4_jaccard_join,
    "op5_decontamination": decontaminate.op5_decontamination,
    "op6_url_rules": url_rules.op6_url_rules,
    "op7_mixing": mixing.op7_mixing,
    "op8_exact_topk": exact_topk.op8_exact_topk,
    "op9_token_files": token_files.op9_token_files,
    "op10_pii": pii.op10_pii,
}

ORACLES = {"op4_jaccard_join": jaccard.OP4_SQL, "op6_url_rules": url_rules.OP6_SQL, "op8_exact_topk": exact_topk.OP8_SQL}
