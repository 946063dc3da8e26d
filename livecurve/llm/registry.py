"""The queries of this subpackage and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import chat_format, decontaminate, language_id, lm_score, ngram_join, quality_rules, sentence_pieces, sharding, toxicity, url_filter


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_token_combination_join": ngram_join.query,
        "op2_hypergeometric_shards": sharding.query,
        "op3_prefix_decontamination": decontaminate.query,
        "op4_kneser_ney_toxicity": toxicity.query,
        "op5_rank_order_language": language_id.query,
        "op6_rule_bitmask_ledger": quality_rules.query,
        "op7_suffix_array_pieces": sentence_pieces.query,
        "op8_hashed_maxent_lm": lm_score.query,
        "op9_path_template_tree": url_filter.query,
        "op10_template_compiler": chat_format.query,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op3_prefix_decontamination": decontaminate.SQL,
        "op6_rule_bitmask_ledger": quality_rules.sql(),
        "op10_template_compiler": chat_format.SQL,
    }
