"""All registered queries of the engine and their SQL twins."""

from __future__ import annotations

from .plans import relational, streams, workloads  # noqa: F401  (registering)

QUERIES = dict(workloads.QUERIES)
ORACLE_SQL = dict(workloads.ORACLE_SQL)
