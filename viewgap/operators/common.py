"""Registration of an operator with its SQL."""

from __future__ import annotations

from collections.abc import Callable


class Catalogue:
    """Queries and their SQL, collected by decorators."""

    def __init__(self):
        self.queries: dict[str, Callable] = {}
        self.sql: dict[str, str] = {}

    def __call__(self, sql: str | None = None):
        def register(f: Callable) -> Callable:
            self.queries[f.__name__] = f
            if sql is not None:
                self.sql[f.__name__] = sql
            return f

        return register
