"""All registered queries of the engine and their SQL oracles."""

from __future__ import annotations

from importlib import import_module

_MODULES = ["query_layouts", "query_recipes", "query_products", "query_tiling", "query_applications", "query_storage", "query_streams", "query_relational"]

QUERIES: dict = {}
SQL: dict = {}
for _name in _MODULES:
    _module = import_module(f"tilecurve.workloads.{_name}")
    QUERIES |= _module.QUERIES
    SQL |= _module.SQL
