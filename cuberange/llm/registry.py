"""Queries of this folder and their SQL, for the driver's entry module."""

from . import decontamination, jaccard_join, language, line_dedup, neighbours, packing, pii, sharding, toxicity, url_filter

QUERIES = {
    "op1_jaccard_join": jaccard_join.op1_jaccard_join,
    "op2_nearest_neighbours": neighbours.op2_nearest_neighbours,
    "op3_language_id": language.op3_language_id,
    "op4_url_filters": url_filter.op4_url_filters,
    "op5_toxicity": toxicity.op5_toxicity,
    "op6_sharding": sharding.op6_sharding,
    "op7_line_dedup": line_dedup.op7_line_dedup,
    "op8_pii": pii.op8_pii,
    "op9_packing": packing.op9_packing,
    "op10_decontamination": decontamination.op10_decontamination,
}
ORACLES = {
    "op1_jaccard_join": jaccard_join.ORACLE,
    "op4_url_filters": url_filter.ORACLE,
    "op7_line_dedup": line_dedup.ORACLE,
}
