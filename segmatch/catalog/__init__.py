"""Named queries over the given tables, with their SQL twins."""

from __future__ import annotations

from segmatch.catalog import decode, relational, search, streams

MODULES = (search, decode, relational, streams)


def queries() -> dict:
    return {name: f for m in MODULES for name, f in m.Q.items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for m in MODULES for name, sql in m.SQL.items()}
