"""One registry of queries and their SQL, by name, so that each entry keeps the ids of the survey that it covers."""

from __future__ import annotations

import importlib
import importlib.util
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from lakecatalog.plans.duck import with_views


@dataclass(frozen=True)
class Query:
    name: str
    run: Callable[[SparkSession, str], DataFrame]
    sql: str | None
    ids: tuple[str, ...]


_QUERIES: dict[str, Query] = {}


def query(*ids: str, sql: str | None = None, views: tuple[str, ...] = ()):
    """Registers a function under its own name, with the survey's ids that it covers."""

    def add(run: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
        if run.__name__ in _QUERIES:
            raise ValueError(f"{run.__name__} is registered twice")
        _QUERIES[run.__name__] = Query(run.__name__, run, with_views(*views, body=sql) if sql and views else sql, ids)
        return run

    return add


def _load() -> None:
    for name in ("catalog", "paths", "content", "provenance", "running", "search", "profile", "relational"):
        if importlib.util.find_spec(f"lakecatalog.plans.q_{name}"):
            importlib.import_module(f"lakecatalog.plans.q_{name}")


def registered() -> dict[str, Query]:
    _load()  # a module that has been imported already registers nothing again
    return _QUERIES


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {q.name: q.run for q in registered().values()}


def oracle_sql() -> dict[str, str]:
    return {q.name: q.sql for q in registered().values() if q.sql}


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return registered()["team_story"].run(spark, sf_dir)
