"""Queries of the training-data operators, and their SQL where SQL can express them."""

from __future__ import annotations

from . import bpe, chat, decontaminate, host_rules, language_model, pii, quality_model, simhash, suffix_dedup, warc


def queries() -> dict:
    return {
        "op1_bpe_round_trip": bpe.op1_bpe_round_trip,
        "op2_warc_derivatives": warc.op2_warc_derivatives,
        "op3_chat_formatting": chat.op3_chat_formatting,
        "op4_stupid_backoff": language_model.op4_stupid_backoff,
        "op5_pii_pseudonyms": pii.op5_pii_pseudonyms,
        "op6_simhash_dedup": simhash.op6_simhash_dedup,
        "op7_quality_classifier": quality_model.op7_quality_classifier,
        "op8_host_rules": host_rules.op8_host_rules,
        "op9_suffix_dedup": suffix_dedup.op9_suffix_dedup,
        "op10_decontaminate": decontaminate.op10_decontaminate,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op3_chat_formatting": chat.OP3_SQL,
        "op4_stupid_backoff": language_model.OP4_SQL,
        "op8_host_rules": host_rules.OP8_SQL,
        "op10_decontaminate": decontaminate.OP10_SQL,
    }
