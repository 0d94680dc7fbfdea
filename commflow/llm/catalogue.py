"""Queries of the ten operators and their SQL, by name."""

from __future__ import annotations

from commflow.llm import chat_query, decontaminate_query, jaccard_query, language_model_query, lengths_query, mixture_query, passages_query, quality_query, token_files_query, warc_query

_ALL = (chat_query, lengths_query, quality_query, warc_query, token_files_query, decontaminate_query, jaccard_query, passages_query, mixture_query, language_model_query)
QUERIES = {name: query for module in _ALL for name, query in module.QUERIES.items()}
ORACLES = {name: sql for module in _ALL for name, sql in module.ORACLES.items()}
