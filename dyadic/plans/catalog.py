"""All queries of the library, and the SQL of those that SQL can express."""

from __future__ import annotations

from dyadic.plans import core_queries, relational, workloads
from dyadic.streaming import queries as streams

QUERIES = core_queries.QUERIES | relational.QUERIES | workloads.QUERIES | streams.QUERIES
SQL = core_queries.SQL | relational.SQL | workloads.SQL | streams.SQL
