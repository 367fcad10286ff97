"""Queries of this subpackage and the SQL they are held against."""

from __future__ import annotations


def queries() -> dict:
    from levelset.llm import decontaminate, host_rules, html_text, licenses, lm_score, mixing, pii, simhash, toxicity, url_filter

    return {
        "op1_main_text": html_text.op1_main_text,
        "op2_url_filter": url_filter.op2_url_filter,
        "op3_decontaminate": decontaminate.op3_decontaminate,
        "op4_lm_score": lm_score.op4_lm_score,
        "op5_pii": pii.op5_pii,
        "op6_license_scan": licenses.op6_license_scan,
        "op7_toxicity": toxicity.op7_toxicity,
        "op8_host_rules": host_rules.op8_host_rules,
        "op9_mixing": mixing.op9_mixing,
        "op10_simhash": simhash.op10_simhash,
    }


def oracle_sql() -> dict:
    from levelset.llm import oracles

    return oracles.SQL
