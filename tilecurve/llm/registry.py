"""All queries and SQL oracles of this subpackage."""

from __future__ import annotations

from importlib import import_module

_MODULES = ["packing", "url_filters", "line_quality", "top_k", "chat_trees", "warc", "backoff_lm", "prefix_tree_join", "byte_bpe", "language_id"]

QUERIES: dict = {}
SQL: dict = {}
for _name in _MODULES:
    _module = import_module(f"tilecurve.llm.{_name}")
    QUERIES |= _module.QUERIES
    SQL |= _module.SQL

_pipeline = import_module("corpus_pipeline")
QUERIES |= _pipeline.QUERIES
if _pipeline.ORACLE_SQL:
    SQL["pipeline"] = _pipeline.ORACLE_SQL
