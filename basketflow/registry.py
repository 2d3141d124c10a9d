"""Where queries and their SQL are registered."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from basketflow.functions.itemsets import canonical

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return add


def told(found: DataFrame, *more: str) -> DataFrame:
    """level, itemset as text, cnt and ``more``."""
    return found.select("level", canonical(F.col("itemset")).alias("itemset"), "cnt", *more)


def by_key(tx: DataFrame, size: int, key: str = "tid") -> DataFrame:
    """Segments that are ranges of a key: order-free and the same in SQL."""
    return tx.withColumn("seg", F.floor(F.col(key) / size))
