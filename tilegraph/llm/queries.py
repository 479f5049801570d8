"""The registered queries of this subpackage and their SQL."""

from __future__ import annotations

from tilegraph.llm import embedding_dedup, exact_dedup, html_text, mixing, packing, quality, secrets, simhash, substring_dedup, token_counts


def queries() -> dict:
    return {
        "op1_embedding_near_dedup": embedding_dedup.op1_embedding_near_dedup,
        "op2_quality_classifier": quality.op2_quality_classifier,
        "op3_substring_dedup": substring_dedup.op3_substring_dedup,
        "op4_html_text": html_text.op4_html_text,
        "op5_mixing": mixing.op5_mixing,
        "op6_packing": packing.op6_packing,
        "op7_exact_dedup": exact_dedup.op7_exact_dedup,
        "op8_simhash_near_dedup": simhash.op8_simhash_near_dedup,
        "op9_token_counts": token_counts.op9_token_counts,
        "op10_secret_scan": secrets.op10_secret_scan,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op1_embedding_near_dedup": embedding_dedup.OP1_SQL,
        "op3_substring_dedup": substring_dedup.OP3_SQL,
        "op5_mixing": mixing.OP5_SQL,
        "op7_exact_dedup": exact_dedup.OP7_SQL,
    }
