"""Queries of this subpackage and their SQL, by name."""

from __future__ import annotations

from . import decontamination, exact_dedup, html_text, jaccard, language_id, sentencepieces, sharding, token_counts, url_filter, warc


def queries() -> dict:
    return {
        "op1_token_counts": token_counts.op1_token_counts,
        "op2_exact_dedup": exact_dedup.op2_exact_dedup,
        "op3_warc": warc.op3_warc,
        "op4_html_text": html_text.op4_html_text,
        "op5_url_filter": url_filter.op5_url_filter,
        "op6_decontamination": decontamination.op6_decontamination,
        "op7_sharding": sharding.op7_sharding,
        "op8_language_id": language_id.op8_language_id,
        "op9_jaccard_join": jaccard.op9_jaccard_join,
        "op10_sentencepiece": sentencepieces.op10_sentencepiece,
    }


def oracle_sql() -> dict[str, str]:
    return {"op2_exact_dedup": exact_dedup.OP2_SQL}
