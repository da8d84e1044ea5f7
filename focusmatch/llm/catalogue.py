"""Queries over the corpus tables, and their SQL where SQL can express them."""

from __future__ import annotations

from focusmatch.llm import q_mixing, q_packing, q_piecewise, q_quality, q_secrets, q_simhash, q_token_counts, q_token_files, q_topk, q_urls

_MODULES = (q_mixing, q_packing, q_piecewise, q_quality, q_simhash, q_topk, q_secrets, q_token_counts, q_token_files, q_urls)

QUERIES = {name: query for module in _MODULES for name, query in module.QUERIES.items()}
ORACLES = {name: sql for module in _MODULES for name, sql in getattr(module, "ORACLES", {}).items()}
