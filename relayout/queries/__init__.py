"""One function per registered query; ``queries()`` and ``oracle_sql()`` gather them."""

from __future__ import annotations

import importlib
from collections.abc import Callable

MODULES = ["graph_queries", "layer_queries", "plan_queries", "sample_queries", "relational_queries", "stream_queries"]
REGISTERED: dict[str, Callable] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    """Registers a function (spark, sf_dir) -> DataFrame, with its DuckDB twin where SQL can express it."""

    def add(f):
        key = name or f.__name__
        if key in REGISTERED and REGISTERED[key].__module__ != f.__module__:
            raise ValueError(f"two queries are named {key}")
        REGISTERED[key] = f
        if sql:
            ORACLES[key] = sql
        return f

    return add


def _load() -> None:
    for m in MODULES:
        importlib.import_module(f"{__name__}.{m}")


def queries() -> dict[str, Callable]:
    _load()
    return dict(REGISTERED)


def oracle_sql() -> dict[str, str]:
    _load()
    return dict(ORACLES)
