"""The operators' queries and their SQL."""

from ruleparley.llm import exact_dedup, html_extract, lm_score, packing, quality_classifier, quality_rules, simhash_near_dedup, source_mixing, url_filter, warc

QUERIES = {
    "op1_ftrl_quality_classifier": quality_classifier.query,
    "op2_maximum_run_extraction": html_extract.query,
    "op3_splittable_warc": warc.query,
    "op4_backoff_automaton_lm": lm_score.query,
    "op5_risk_controlled_rules": quality_rules.query,
    "op6_association_rule_url_filter": url_filter.query,
    "op7_sum_of_squares_packing": packing.query,
    "op8_source_mixing": source_mixing.query,
    "op9_digest_index_dedup": exact_dedup.query,
    "op10_simhash_near_dedup": simhash_near_dedup.query,
}
SQL = {
    "op3_splittable_warc": warc.SQL,
    "op5_risk_controlled_rules": quality_rules.SQL,
    "op8_source_mixing": source_mixing.SQL,
    "op9_digest_index_dedup": exact_dedup.SQL,
}
