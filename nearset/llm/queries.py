"""The subpackage's driver queries and their SQL."""

from __future__ import annotations

from . import forest, langid, linefreq, packing, pages, pieces, sharding, simhash, toxicity, weighted


def queries() -> dict:
    return {
        "op1_sentencepiece": pieces.op1_sentencepiece,
        "op2_simhash": simhash.op2_simhash,
        "op3_toxicity": toxicity.op3_toxicity,
        "op4_sharding": sharding.op4_sharding,
        "op5_hash_forest": forest.op5_hash_forest,
        "op6_packing": packing.op6_packing,
        "op7_html_text": pages.op7_html_text,
        "op8_weighted_sampling": weighted.op8_weighted_sampling,
        "op9_line_frequency": linefreq.op9_line_frequency,
        "op10_language_id": langid.op10_language_id,
    }


def oracle_sql() -> dict[str, str]:
    return {"op9_line_frequency": linefreq.op9_sql()}
