"""The registered queries: name -> (Spark query, DuckDB oracle or None)."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

Query = Callable[[SparkSession, str], DataFrame]


class Registry(dict):
    """name -> (query, sql)."""

    def add(self, name: str, query: Query, sql: str | None = None) -> None:
        if name in self:
            raise ValueError(f"two queries are named {name}")
        self[name] = query, sql


def all_queries() -> Registry:
    from trigraph.queries import graph, methods, relational, workloads

    found = Registry()
    for part in (graph, methods, workloads, relational):
        part.register(found)
    return found
