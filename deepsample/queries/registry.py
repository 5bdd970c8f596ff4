"""Registered queries: each pairs a DataFrame plan with the same question in DuckDB's SQL, where SQL can ask it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    """Register a (spark, sf_dir) -> DataFrame function under its name, with its SQL twin."""

    def register(f):
        key = name or f.__name__
        QUERIES[key] = f
        if sql:
            ORACLES[key] = sql
        return f

    return register


def r6(c: Column | str, name: str) -> Column:
    """A double rounded to six digits, as the twins are compared by value."""
    return F.round((F.col(c) if isinstance(c, str) else c).cast("double"), 6).alias(name)
