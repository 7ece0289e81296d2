"""Registered queries: name -> Spark query, and where SQL can say it, name -> the same in DuckDB's SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

Query = Callable[[SparkSession, str], DataFrame]


class Registry:
    def __init__(self) -> None:
        self.queries: dict[str, Query] = {}
        self.sql: dict[str, str] = {}

    def add(self, name: str, query: Query, sql: str | None = None) -> None:
        if name in self.queries:
            raise ValueError(f"{name} is registered")
        self.queries[name] = query
        if sql:
            self.sql[name] = sql


def everything() -> Registry:
    from cubeforge.queries import cubes, plans, streams, surround

    found = Registry()
    for part in (cubes, plans, surround, streams):
        part.register(found)
    return found
