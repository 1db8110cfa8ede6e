"""All registered queries of the engine and their DuckDB counterparts."""

from __future__ import annotations

from . import matrix_queries, relational_queries, stream_queries

FLAGSHIP = "flagship_part_lineitem_blocks"
_MODULES = (matrix_queries, relational_queries, stream_queries)


def queries() -> dict:
    return {k: f for m in _MODULES for k, f in m.QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {k: q for m in _MODULES for k, q in m.SQL.items()}
