"""A list of named queries and the SQL each is held against."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

Query = Callable[[SparkSession, str], DataFrame]


class Registry:
    def __init__(self) -> None:
        self.queries: dict[str, Query] = {}
        self.sql: dict[str, str] = {}

    def put(self, name: str, query: Query, sql: str | None) -> None:
        if name in self.queries:
            raise ValueError(f"{name} is registered twice")
        self.queries[name] = query
        if sql is not None:
            self.sql[name] = sql

    def add(self, sql: str | None = None):
        def keep(f: Query) -> Query:
            self.put(f.__name__, f, sql)
            return f

        return keep
