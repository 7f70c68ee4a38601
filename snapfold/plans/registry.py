"""Where queries and their SQL twins are put under their names."""

from __future__ import annotations

from collections.abc import Callable


class Registry:
    def __init__(self):
        self.queries: dict[str, Callable] = {}
        self.oracles: dict[str, str] = {}

    def add(self, oracle: str | None = None) -> Callable:
        def put(f: Callable) -> Callable:
            if f.__name__ in self.queries:
                raise ValueError(f"{f.__name__} is there already")
            self.queries[f.__name__] = f
            if oracle:
                self.oracles[f.__name__] = oracle
            return f

        return put
