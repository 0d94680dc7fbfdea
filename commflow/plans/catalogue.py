"""All queries of the library and their DuckDB twins, by name."""

from __future__ import annotations

from commflow.plans import experiment_queries, extended_queries, method_queries, relational_queries

_ALL = (method_queries, experiment_queries, relational_queries, extended_queries)
QUERIES: dict = {name: q for m in _ALL for name, q in m.QUERIES.items()}
ORACLES: dict = {name: s for m in _ALL for name, s in m.ORACLES.items()}
