"""A query and the SQL that checks it are written side by side and collected here."""

from __future__ import annotations

from collections.abc import Callable

QUERIES: dict[str, Callable] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    """Register a function of (spark, sf_dir) under its name, with DuckDB SQL if SQL can express it."""

    def add(fn):
        key = name or fn.__name__
        QUERIES[key] = fn
        if sql:
            ORACLES[key] = sql
        return fn

    return add


def add(key: str, fn: Callable, sql: str | None = None) -> None:
    QUERIES[key] = fn
    if sql:
        ORACLES[key] = sql
