"""Registration of queries and their SQL twins."""

from __future__ import annotations

from collections.abc import Callable


class Book:
    """``@book.query(name, sql)`` registers a (spark, sf_dir) -> DataFrame function."""

    def __init__(self) -> None:
        self.queries: dict[str, Callable] = {}
        self.oracles: dict[str, str] = {}

    def query(self, name: str, sql: str | None = None) -> Callable:
        def keep(f: Callable) -> Callable:
            if name in self.queries:
                raise ValueError(f"two queries named {name}")
            self.queries[name] = f
            if sql:
                self.oracles[name] = sql
            return f

        return keep
