"""Planner, registered queries with their DuckDB text, and the relational set."""
