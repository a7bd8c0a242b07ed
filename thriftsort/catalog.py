
from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

Query = Callable[[SparkSession, str], DataFrame]


@dataclass(frozen=True)
class Entry:
    name: str
    inventory: str
    query: Query
    sql: str | None


_entries: dict[str, Entry] = {}


def register(inventory: str, sql: str | None = None, name: str | None = None) -> Callable[[Query], Query]:
    """Registers a query under its function's name."""

    def add(f: Query) -> Query:
        key = name or f.__name__
        if key in _entries:
            raise ValueError(f"{key} is registered twice")
        _entries[key] = Entry(key, inventory, f, sql)
        return f

    return add


def entries() -> dict[str, Entry]:
    from thriftsort import queries as _  # noqa: F401  fills the registry

    return dict(_entries)


def queries() -> dict[str, Query]:
    return {k: e.query for k, e in entries().items()}


def oracle_sql() -> dict[str, str]:
    return {k: e.sql for k, e in entries().items() if e.sql}
