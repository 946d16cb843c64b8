"""Registry of the engine's own queries and of their DuckDB oracles."""

from __future__ import annotations

from coaccess.plans import core_queries, relational

QUERIES = core_queries.QUERIES | relational.QUERIES
ORACLES = core_queries.ORACLES | relational.ORACLES
