"""All queries of the core and their SQL."""

from __future__ import annotations

from . import more_oracles, more_queries, oracles, queries

QUERIES = queries.QUERIES | more_queries.QUERIES
SQL = oracles.SQL | more_oracles.SQL
