"""Queries by key: each a Spark callable and, where SQL can express it, DuckDB SQL for the same rows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def add(key: str, query: Query, oracle: str | None = None) -> None:
    QUERIES[key] = query
    if oracle:
        ORACLES[key] = oracle


def rounded(df: DataFrame, places: int = 6) -> DataFrame:
    """Doubles rounded, so that engines' last digits don't matter; a negative zero becomes zero."""
    return df.select(*[(F.round(F.col(f"`{n}`"), places) + F.lit(0.0)).alias(n) if t in ("double", "float") else F.col(f"`{n}`") for n, t in df.dtypes])
