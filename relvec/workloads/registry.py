"""All queries of the engine and their SQL."""

from __future__ import annotations

from relvec.workloads import experiments, ops, retrieval, streams


def queries() -> dict:
    return retrieval.queries() | experiments.queries() | ops.queries() | streams.queries()


def oracle_sql() -> dict[str, str]:
    return retrieval.oracle_sql() | ops.oracle_sql() | streams.oracle_sql()
