"""The query catalogue of the engine's own methods: Spark queries and their DuckDB twins."""

from __future__ import annotations

from braidstream.plans import catalog_measures, catalog_operators, catalog_sweeps  # noqa: F401  they register their queries
from braidstream.plans.catalog_joins import ORACLE_SQL, QUERIES

__all__ = ["ORACLE_SQL", "QUERIES"]
