"""Registered queries and their DuckDB oracles."""

from . import methods, relational, window_queries, workload_queries

PARTS = (methods, workload_queries, window_queries, relational)
QUERIES = {name: query for part in PARTS for name, query in part.QUERIES.items()}
ORACLES = {name: sql for part in PARTS for name, sql in part.ORACLES.items()}
