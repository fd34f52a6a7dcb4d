"""How query modules list what they register."""

from __future__ import annotations

from collections.abc import Callable


def registrar() -> tuple[dict, Callable]:
    found: dict[str, tuple[Callable, str | None]] = {}

    def query(sql: str | None = None) -> Callable:
        def add(f: Callable) -> Callable:
            found[f.__name__] = (f, sql)
            return f

        return add

    return found, query
