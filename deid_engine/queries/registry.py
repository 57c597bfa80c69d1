"""Collects the named queries of the engine and their DuckDB equivalents."""

from __future__ import annotations

import importlib

_QUERIES: dict = {}
_SQL: dict = {}


def query(name: str, sql: str | None = None):
    """Register a (spark, sf_dir) -> DataFrame function under a name, with its SQL if there is one."""

    def keep(fn):
        _QUERIES[name] = fn
        if sql:
            _SQL[name] = sql
        return fn

    return keep


def _import_all() -> None:
    for module in ("anonymity", "texts", "surround"):
        importlib.import_module(f"deid_engine.queries.{module}")


def queries() -> dict:
    _import_all()
    return dict(_QUERIES)


def oracle_sql() -> dict:
    _import_all()
    return dict(_SQL)
