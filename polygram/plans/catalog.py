"""All named queries and their SQL."""

from __future__ import annotations

from . import identification, models, relational, robustness, search, similarity

MODULES = [identification, similarity, models, search, robustness, relational]
QUERIES = {k: v for m in MODULES for k, v in m.QUERIES.items()}
ORACLE_SQL = {k: v for m in MODULES for k, v in m.ORACLE_SQL.items()}
