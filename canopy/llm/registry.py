"""The queries of this subpackage by name, and their SQL where it can express them."""

from __future__ import annotations

from canopy.llm import exact_dedup, html_extract, mixing, ngram_join, packing, quality_classifier, quality_rules, secret_scan, token_counts, toxicity

QUERIES = {
    "op1_mixing": mixing.query,
    "op2_ngram_join": ngram_join.query,
    "op2_ngram_links": ngram_join.links_query,
    "op3_packing": packing.query,
    "op4_quality_classifier": quality_classifier.query,
    "op5_toxicity": toxicity.query,
    "op6_html_extract": html_extract.query,
    "op7_exact_dedup": exact_dedup.query,
    "op8_token_counts": token_counts.query,
    "op9_quality_rules": quality_rules.query,
    "op10_secret_scan": secret_scan.query,
}
SQL = {
    "op1_mixing": mixing.SQL,
    "op2_ngram_join": ngram_join.SQL,
    "op2_ngram_links": ngram_join.LINKS_SQL,
    "op7_exact_dedup": exact_dedup.SQL,
}
