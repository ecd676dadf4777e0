"""Queries of this subpackage and their SQL."""

from __future__ import annotations

from . import decontaminate, jaccard_join, nearest, packing, personal_data, quality, repeated_spans, suffix_dedup, toxicity, url_filter

QUERIES = {
    "op1_decontaminate": decontaminate.query,
    "op2_personal_data": personal_data.query,
    "op3_jaccard_join": jaccard_join.query,
    "op4_toxicity": toxicity.query,
    "op5_nearest": nearest.query,
    "op6_packing": packing.query,
    "op7_quality": quality.query,
    "op8_repeated_spans": repeated_spans.query,
    "op9_suffix_dedup": suffix_dedup.query,
    "op10_url_filter": url_filter.query,
}
SQL = {
    "op3_jaccard_join": jaccard_join.SQL,
    "op8_repeated_spans": repeated_spans.SQL,
    "op10_url_filter": url_filter.SQL,
}
