"""All queries of the package by name, each with its SQL where SQL can say it."""

from __future__ import annotations

from importlib import import_module

FLAGSHIP = "a20_clustered_search"
_QUERIES: dict = {}
_ORACLES: dict = {}


def query(name: str, sql: str | None = None):
    """Decorator: registers a query (spark, sf_dir) -> DataFrame under name."""

    def keep(f):
        _QUERIES[name] = f
        if sql:
            _ORACLES[name] = sql
        return f

    return keep


def _load() -> None:
    for name in ("search", "costs", "groups", "network", "tables", "streams", "workloads", "surface"):
        import_module(f"netquery.plans.{name}")


def queries() -> dict:
    _load()
    return _QUERIES


def oracles() -> dict:
    _load()
    return _ORACLES
