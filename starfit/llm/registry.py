"""The queries of the training-data operators and the SQL that checks them."""

from __future__ import annotations

from starfit.llm import chat_format, decontaminate, language_id, oracles, packing, quality_model, quality_rules, secrets, simhash, substrings, tokens


def queries() -> dict:
    return {
        "op1_decontaminate": decontaminate.query,
        "op2_quality_classifier": quality_model.query,
        "op3_secret_scan": secrets.query,
        "op4_token_counts": tokens.query,
        "op5_substring_dedup": substrings.query,
        "op6_best_fit_packing": packing.query,
        "op7_simhash_near_dedup": simhash.query,
        "op8_chat_format": chat_format.query,
        "op9_language_id": language_id.query,
        "op10_quality_rules": quality_rules.query,
    }


def oracle_sql() -> dict[str, str]:
    return oracles.SQL
