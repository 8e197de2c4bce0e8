"""The registered queries of this subpackage and their SQL."""

from __future__ import annotations

from chunkgrid.llm import jaccard, lm, mixing, packing, passages, quality, tokens, url_rules, vectors, warc


def queries() -> dict:
    return {
        "op1_mix_sources": mixing.query,
        "op2_pack_tiers": packing.query,
        "op3_warc_archives": warc.query,
        "op4_token_counts": tokens.query,
        "op5_vector_neardup": vectors.query,
        "op6_url_rules": url_rules.query,
        "op7_shared_passages": passages.query,
        "op8_jaccard_join": jaccard.query,
        "op9_lm_scores": lm.query,
        "op10_quality_rules": quality.query,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op3_warc_archives": warc.SQL,
        "op5_vector_neardup": vectors.SQL,
        "op6_url_rules": url_rules.SQL,
        "op8_jaccard_join": jaccard.SQL,
    }
