"""Names of queries, with their functions and SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

Query = Callable[[SparkSession, str], DataFrame]


class Registry:
    def __init__(self):
        self.queries: dict[str, Query] = {}
        self.sql: dict[str, str] = {}

    def add(self, name: str, fn: Query, sql: str | None = None) -> None:
        if name in self.queries:
            raise ValueError(f"two queries named {name}")
        self.queries[name] = fn
        if sql is not None:
            self.sql[name] = sql

    def __call__(self, name: str, sql: str | None = None):
        def take(fn: Query) -> Query:
            self.add(name, fn, sql)
            return fn

        return take
