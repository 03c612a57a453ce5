"""The queries of this subpackage and their SQL, by name."""

from __future__ import annotations

from importlib import import_module

#: module, query function
OPERATORS = (
    ("simhash", "op1_simhash"),
    ("maxscore", "op2_maxscore"),
    ("toxicity", "op3_toxicity"),
    ("tokenfile", "op4_token_file"),
    ("wrapper", "op5_wrapper_induction"),
    ("mixing", "op6_ipf_mixing"),
    ("passages", "op7_compact_windows"),
    ("packing", "op8_nnls_packing"),
    ("anisotropic", "op9_anisotropic_ann"),
    ("suffix", "op10_suffix_dedup"),
)


def queries() -> dict:
    return {name: getattr(import_module(f"blockinv.llm.{module}"), name) for module, name in OPERATORS}


def oracle_sql() -> dict[str, str]:
    out: dict[str, str] = {}
    for module, _ in OPERATORS:
        out |= import_module(f"blockinv.llm.{module}").ORACLE_SQL
    return out
