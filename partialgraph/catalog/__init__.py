"""Registered queries with their DuckDB counterparts, by family."""
