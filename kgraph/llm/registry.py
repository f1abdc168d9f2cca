"""The operators' queries and their DuckDB statements."""

from kgraph.llm import jaccard, language, licenses, mixing, nearest, pieces, quality, secrets, toxicity, urls

QUERIES = {
    "op1_license_scan": licenses.query,
    "op2_quality_rules": quality.query,
    "op3_nearest_neighbours": nearest.query,
    "op4_language_scores": language.query,
    "op5_toxicity": toxicity.query,
    "op6_secret_scan": secrets.query,
    "op7_piece_encoding": pieces.query,
    "op8_source_mix": mixing.query,
    "op9_jaccard_join": jaccard.query,
    "op10_url_filter": urls.query,
    # the part of two operators' results that SQL can say
    "base_counts_op2": quality.base_query,
    "base_counts_op6": secrets.base_query,
}
#: The others can't be said in SQL (hash functions, learning, positions of matches, search); tests hold them against brute force.
ORACLES = {"op1_license_scan": licenses.ORACLE, "op8_source_mix": mixing.ORACLE, "op9_jaccard_join": jaccard.ORACLE, "op10_url_filter": urls.ORACLE, "base_counts_op2": quality.BASE_ORACLE, "base_counts_op6": secrets.BASE_ORACLE}
