"""Registry of the queries of this subpackage, and their SQL twins where SQL can express them."""

from __future__ import annotations

from importlib import import_module

#: query name -> module of this subpackage that defines it
WHERE = {
    "op1_chat_formatting": "tool_chat",
    "op1_tool_calls": "tool_chat",
    "op2_exact_dedup": "exact_dedup",
    "op3_sentencepiece": "pieces",
    "op4_simhash_near_dedup": "simhash",
    "op5_lm_scoring": "mixing",
    "op6_line_dedup": "line_dedup",
    "op6_passage_dedup": "line_dedup",
    "op7_decontaminate": "decontaminate",
    "op8_substring_dedup": "substrings",
    "op9_html_extraction": "html_text",
    "op10_toxicity": "toxicity",
}


def queries() -> dict:
    return {name: getattr(import_module(f"{__package__}.{module}"), name) for name, module in WHERE.items()}


def oracle_sql() -> dict[str, str]:
    out = {}
    for name, module in WHERE.items():
        sql = getattr(import_module(f"{__package__}.{module}"), "ORACLES", {}).get(name)
        if sql:
            out[name] = sql
    return out
