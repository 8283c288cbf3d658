"""The registered queries of the corpus operators, one per operator, and their SQL twins."""

from netrecur.llm import decontamination, exact_dedup, language_id, near_dedup, packing, quality, token_counts, token_store, toxicity, url_filter

QUERIES = {
    "op1_exact_dedup": exact_dedup.op1_exact_dedup,
    "op2_token_counts": token_counts.op2_token_counts,
    "op3_language_id": language_id.op3_language_id,
    "op4_url_filter": url_filter.op4_url_filter,
    "op5_token_store": token_store.op5_token_store,
    "op6_best_fit_packing": packing.op6_best_fit_packing,
    "op7_near_dedup": near_dedup.op7_near_dedup,
    "op8_quality": quality.op8_quality,
    "op9_decontamination": decontamination.op9_decontamination,
    "op10_toxicity": toxicity.op10_toxicity,
}

ORACLE_SQL = {**exact_dedup.ORACLE, **url_filter.ORACLE}
