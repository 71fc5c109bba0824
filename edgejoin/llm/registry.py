"""Queries and SQL of the operators of this subpackage, and of the pipeline."""

from __future__ import annotations

import importlib

MODULES = ["chunk_dedup", "bpe", "language_id", "quality", "mixing", "pii", "jaccard_join", "suffix_dedup", "multi_index", "bit_sliced"]

QUERIES: dict = {}
ORACLE: dict[str, str] = {}
for _name in MODULES:
    _module = importlib.import_module(f"edgejoin.llm.{_name}")
    QUERIES |= _module.QUERIES
    ORACLE |= _module.ORACLE
