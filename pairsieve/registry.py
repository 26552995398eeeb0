"""Every query of the library by name, and its SQL twin where there is one."""

from __future__ import annotations

from importlib import import_module

MODULES = ("queries_filter", "queries_language", "queries_score", "queries_ops", "workloads")
QUERIES: dict = {}
SQL: dict[str, str] = {}
for _m in MODULES:
    _mod = import_module(f"pairsieve.{_m}")
    QUERIES |= _mod.QUERIES
    SQL |= _mod.SQL
