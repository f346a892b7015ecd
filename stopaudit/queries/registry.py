"""All queries of the library and their SQL twins."""

from __future__ import annotations

from stopaudit.queries.base import ORACLES, QUERIES, Query


def _load() -> None:
    from stopaudit.queries import core, learned, measures, relational  # noqa: F401


def queries() -> dict[str, Query]:
    """Query by name."""
    _load()
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    """DuckDB SQL by query name."""
    _load()
    return dict(ORACLES)
