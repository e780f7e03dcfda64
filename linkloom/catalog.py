"""All registered queries of the engine and the SQL that each is held against."""

from __future__ import annotations

import importlib
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

Query = Callable[[SparkSession, str], DataFrame]

FLAGSHIP = "vote_scores"
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}
MODULES = (
    "operators.acquisition", "operators.parsing", "operators.graph", "operators.statistics", "operators.indexing", "operators.phrases",
    "operators.keywords", "operators.directory", "operators.similar", "operators.search", "operators.storage", "operators.relational",
    "operators.scalars", "sources.connectors", "streaming.events", "plans.measures", "plans.workloads",
)


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    """Register a query and, where SQL can express it, its oracle."""

    def add(f: Query) -> Query:
        if name in QUERIES:
            raise ValueError(f"two queries are called {name}")
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return add


def load() -> None:
    for name in MODULES:
        importlib.import_module(f"linkloom.{name}")
