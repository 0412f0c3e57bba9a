"""Name -> (callable, SQL) of every query of the package."""

from __future__ import annotations

from collections.abc import Callable
from importlib import import_module

from pyspark.sql import DataFrame, SparkSession

Runner = Callable[[SparkSession, str], DataFrame]
_RUNNERS: dict[str, Runner] = {}
_SQL: dict[str, str] = {}
_MODULES = ("geo", "outliers", "analytics", "selection", "dashboard", "relational")


def query(name: str, sql: str | None = None) -> Callable[[Runner], Runner]:
    """Register a function as a query, with its SQL where there is one."""

    def keep(run: Runner) -> Runner:
        if name in _RUNNERS:
            raise ValueError(f"query {name} is defined twice")
        _RUNNERS[name] = run
        if sql is not None:
            _SQL[name] = sql
        return run

    return keep


def _load() -> None:
    for module in _MODULES:
        import_module(f"certscope.queries.{module}")


def queries() -> dict[str, Runner]:
    _load()
    return dict(_RUNNERS)


def oracle_sql() -> dict[str, str]:
    _load()
    return dict(_SQL)
