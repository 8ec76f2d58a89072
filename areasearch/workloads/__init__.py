"""The engine's registered queries and their SQL twins."""

from __future__ import annotations

from . import measures, methods, relational, streams
from .registry import QUERIES, SQL

__all__ = ["measures", "methods", "relational", "streams", "oracle_sql", "queries"]


def queries() -> dict:
    return dict(QUERIES)


def oracle_sql() -> dict:
    return dict(SQL)
