"""Queries and oracles of the training-data operators."""

from __future__ import annotations

from . import decontaminate, forest, html_extract, line_dedup, mixing, near_dedup, pii, quality, secrets, substring_dedup


def queries():
    return {
        "op1_line_dedup": line_dedup.op1_line_dedup,
        "op2_html_extract": html_extract.op2_html_extract,
        "op3_quality": quality.op3_quality,
        "op4_substring_dedup": substring_dedup.op4_substring_dedup,
        "op5_decontaminate": decontaminate.op5_decontaminate,
        "op6_near_dedup": near_dedup.op6_near_dedup,
        "op7_secrets": secrets.op7_secrets,
        "op8_mixing": mixing.op8_mixing,
        "op9_pii": pii.op9_pii,
        "op10_forest": forest.op10_forest,
    }


def oracle_sql():
    return {"op1_line_dedup": line_dedup.ORACLE, "op5_decontaminate": decontaminate.ORACLE, "op8_mixing": mixing.ORACLE}
