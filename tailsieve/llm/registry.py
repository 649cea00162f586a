"""Queries and SQL of this subpackage, for __spark_entry__.py."""

from __future__ import annotations

from importlib import import_module

#: query name -> module; the module's function has the query's name, SQL its DuckDB text if there is one.
OPERATORS = {
    "op1_mpeg_audio": "mpeg_audio",
    "op2_language_id": "language_id",
    "op3_substring_dedup": "fingerprint_index",
    "op4_backoff_scores": "backoff",
    "op5_mixing": "mixing",
    "op6_minhash": "minhash",
    "op7_orc_tokens": "orc_tokens",
    "op8_jaccard_join": "jaccard_join",
    "op9_byte_bpe": "byte_bpe",
    "op10_toxicity": "toxicity",
}


def _module(name: str):
    return import_module(f"tailsieve.llm.{OPERATORS[name]}")


def queries() -> dict:
    return {name: getattr(_module(name), name) for name in OPERATORS}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name in OPERATORS if (sql := getattr(_module(name), "SQL", None))}
