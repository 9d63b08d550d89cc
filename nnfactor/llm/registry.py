"""Queries of the training-data operators by name, and SQL for those that SQL can express."""

from nnfactor.llm import bpe, hmm, language, licenses, mixing, near_dedup, neighbours, quality, quotes, urls

QUERIES = {
    "op1_quote_threads": quotes.op1_quote_threads,
    "op2_license_scan": licenses.op2_license_scan,
    "op3_multiprobe_search": neighbours.op3_multiprobe_search,
    "op4_risk_controlled_quality": quality.op4_risk_controlled_quality,
    "op5_pareto_mix": mixing.op5_pareto_mix,
    "op6_hmm_score": hmm.op6_hmm_score,
    "op7_byte_bpe": bpe.op7_byte_bpe,
    "op8_rank_order_language": language.op8_rank_order_language,
    "op9_lsh_forest_dedup": near_dedup.op9_lsh_forest_dedup,
    "op10_url_rules": urls.op10_url_rules,
}

ORACLE_SQL = {"op1_quote_threads": quotes.OP1_SQL, "op5_pareto_mix": mixing.OP5_SQL, "op10_url_rules": urls.OP10_SQL}
