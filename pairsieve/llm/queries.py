"""The corpus operators' queries and their SQL, where SQL can express them."""

from __future__ import annotations

from importlib import import_module

MODULES = ("packing", "near_dedup", "repeated_passages", "vector_search", "huffman_ids", "warc", "bpe_automaton", "exact_dedup", "token_counts", "language_id")


def queries() -> dict:
    return {k: v for m in MODULES for k, v in import_module(f"pairsieve.llm.{m}").QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {k: v for m in MODULES for k, v in import_module(f"pairsieve.llm.{m}").SQL.items()}
