"""Queries of this folder and their DuckDB twins."""

from __future__ import annotations

from . import decontaminate, exact_dedup, mixing, ngram_join, pii, secrets_scan, suffix_dedup, tool_calls, toxicity, url_filter

QUERIES = {
    "op1_toxicity": toxicity.op1,
    "op2_exact_dedup": exact_dedup.op2,
    "op3_personal_data": pii.op3,
    "op4_tool_calls": tool_calls.op4,
    "op5_ngram_join": ngram_join.op5,
    "op6_secret_scan": secrets_scan.op6,
    "op7_fair_mixing": mixing.op7,
    "op8_url_filter": url_filter.op8,
    "op9_repeated_passages": suffix_dedup.op9,
    "op10_decontamination": decontaminate.op10,
}
SQL = {
    "op4_tool_calls": tool_calls.OP4_SQL,
    "op8_url_filter": url_filter.OP8_SQL,
    "op5_ngram_join": ngram_join.OP5_SQL,
    "op2_exact_dedup": exact_dedup.OP2_SQL,
    "op7_fair_mixing": mixing.OP7_SQL,
    "op10_decontamination": decontaminate.OP10_SQL,
}


def queries():
    return dict(QUERIES)


def oracle_sql():
    return dict(SQL)
