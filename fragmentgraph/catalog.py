"""All registered queries and their SQL."""

from __future__ import annotations

from .operators.relational import REG as _relational
from .plans.engine_queries import REG as _engine
from .registry import Query
from .streaming.stream import REG as _streaming

_PARTS = (_engine, _relational, _streaming)


def queries() -> dict[str, Query]:
    return {name: fn for part in _PARTS for name, fn in part.queries.items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for part in _PARTS for name, sql in part.sql.items()}
