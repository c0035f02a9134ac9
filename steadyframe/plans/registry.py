"""All queries of the engine and their SQL twins."""

from __future__ import annotations


def _modules() -> list:
    from . import ext_queries, op_queries, state_queries, workloads

    return [op_queries, workloads, ext_queries, state_queries]


def queries() -> dict:
    return {k: v for m in _modules() for k, v in m.QUERIES.items()}


def sql() -> dict:
    return {k: v for m in _modules() for k, v in m.SQL.items()}
