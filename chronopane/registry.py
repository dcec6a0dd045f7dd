"""Names of all queries of the engine, with DuckDB SQL written independently of the engine's plans."""

from __future__ import annotations

from collections.abc import Callable

QUERIES: dict[str, Callable] = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    """Registers a function of (spark, sf_dir) under its name, with its SQL if it has one."""

    def add(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            SQL[f.__name__] = sql
        return f

    return add


def _load() -> None:
    from . import relational, streams, workloads  # noqa: F401  they register themselves


def flagship(spark, sf_dir):
    _load()
    return QUERIES["x14_sessions_retract"](spark, sf_dir)


def queries() -> dict[str, Callable]:
    _load()
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    _load()
    return dict(SQL)
