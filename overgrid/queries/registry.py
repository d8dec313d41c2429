"""All queries of the library."""

from __future__ import annotations


def _modules():
    from . import core, experiments, ops, streams

    return [core, experiments, ops, streams]


def queries() -> dict:
    return {k: v for m in _modules() for k, v in m.QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {k: v for m in _modules() for k, v in m.SQL.items()}
