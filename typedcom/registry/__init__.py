"""Registered queries of the engine and the SQL that they are checked against."""

from .spark_queries import queries
from .sql import oracle_sql

__all__ = ["queries", "oracle_sql"]
