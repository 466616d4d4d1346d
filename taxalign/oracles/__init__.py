"""The SQL twin of each query that SQL can express, for DuckDB on the given tables."""

from __future__ import annotations

from taxalign.oracles import categories, evidence, graphs, reports


def oracle_sql() -> dict[str, str]:
    return evidence.SQL | categories.SQL | graphs.SQL | reports.SQL
