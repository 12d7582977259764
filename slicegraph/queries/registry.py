"""A query is a function (spark, sf_dir) -> DataFrame, with the SQL that must give the same rows where SQL can."""

from __future__ import annotations

from collections.abc import Callable


class Registry:
    def __init__(self) -> None:
        self.queries: dict[str, Callable] = {}
        self.sql: dict[str, str] = {}

    def add(self, name: str, fn: Callable, sql: str | None = None) -> None:
        if name in self.queries:
            raise ValueError(f"{name} is registered twice")
        self.queries[name] = fn
        if sql is not None:
            self.sql[name] = sql

    def query(self, sql: str | None = None, name: str | None = None):
        def wrap(fn: Callable) -> Callable:
            self.add(name or fn.__name__, fn, sql)
            return fn

        return wrap
