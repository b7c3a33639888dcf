"""Registered workloads, their DuckDB forms, charts."""
