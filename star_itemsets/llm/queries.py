"""The queries of this subpackage and, where SQL can express them, their SQL for DuckDB."""

from __future__ import annotations

from star_itemsets.llm import bpe, chat, embedding_dedup, jaccard_join, line_dedup, lm, mixing, quality_rules, toxicity, url_filters


def queries() -> dict:
    return {
        "op1_url_filters": url_filters.query,
        "op2_lm_scoring": lm.query,
        "op3_bpe_codec": bpe.query,
        "op4_chat_format": chat.query,
        "op5_quality_rules": quality_rules.query,
        "op6_toxicity": toxicity.query,
        "op7_ngram_jaccard_join": jaccard_join.query,
        "op8_source_mixing": mixing.query,
        "op9_line_dedup": line_dedup.query,
        "op10_embedding_dedup": embedding_dedup.query,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op1_url_filters": url_filters.oracle(),
        "op4_chat_format": chat.ORACLE,
        "op5_quality_rules": quality_rules.oracle(),
        "op7_ngram_jaccard_join": jaccard_join.ORACLE,
        "op8_source_mixing": mixing.ORACLE,
        "op9_line_dedup": line_dedup.ORACLE,
        "op10_embedding_dedup": embedding_dedup.ORACLE,
    }
