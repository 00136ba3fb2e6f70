"""Registered queries of the graph engine and their SQL. The operators around the
methods come first, as they are the cheapest to check."""

from __future__ import annotations

from deltainfer.plans import oracle, relational, workloads
from deltainfer.streaming import workloads as streams

QUERIES = relational.QUERIES | workloads.QUERIES | streams.QUERIES
ORACLE_SQL = {name: oracle.pinned(sql) for name, sql in (relational.ORACLE_SQL | workloads.ORACLE_SQL | streams.ORACLE_SQL).items()}
