"""All queries of the methods, by name."""

from __future__ import annotations

from . import queries_core, queries_more, queries_ops


def queries() -> dict:
    return queries_core.Q | queries_more.Q | queries_ops.Q


def oracle_sql() -> dict[str, str]:
    return queries_core.O | queries_more.O | queries_ops.O
