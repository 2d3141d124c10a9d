"""The SQL surface: table functions, scalar functions and aggregates for ``spark.sql``."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

from basketflow.operators.elimination import eliminate_items


@udtf(returnType="itemset array<string>")
class Subsets:
    """``SELECT * FROM baskets, LATERAL k_subsets(items, 2)``: the k-subsets of a basket."""

    def eval(self, items: list[str], k: int) -> Iterator[tuple[list[str]]]:
        for s in combinations(sorted({x for x in items or [] if x is not None}), k):
            yield (list(s),)


@udtf(returnType="seg long, first long, last long")
class Segments:
    """``SELECT * FROM segments(1000, 250)``: the segments of n arrivals, numbered from 0."""

    def eval(self, n: int, size: int) -> Iterator[tuple[int, int, int]]:
        for s in range(-(-n // size)):
            yield s, s * size, min(n, (s + 1) * size) - 1


@udtf(returnType="pre long, depth int, label string")
class HtmlNodes:
    """``SELECT * FROM pages, LATERAL html_nodes(html)``: elements in left-most order."""

    def eval(self, html: str) -> Iterator[tuple[int, int, str]]:
        from basketflow.operators.patterns import _TAG, _VOID

        stack, pre = [], 0
        for m in _TAG.finditer(html or ""):
            if m[3] is None:
                continue
            label = m[3].lower()
            if m[2]:
                if label in stack:
                    while stack.pop() != label:
                        pass
                continue
            yield pre, len(stack), label
            pre += 1
            if label not in _VOID:
                stack.append(label)


@pandas_udf(T.StringType())
def itemset_key(items: pd.Series) -> pd.Series:
    """The canonical text of an itemset."""
    return items.map(lambda x: None if x is None else "|".join(sorted({v for v in x if v is not None})))


@pandas_udf(T.MapType(T.StringType(), T.LongType()))
def elim_items(items: pd.Series, limit: pd.Series) -> dict:
    """Grouped aggregate: group elimination of a group's items; limits that held apart add up."""
    return dict(eliminate_items(items.dropna().tolist(), int(limit.iloc[0]))[0])


@pandas_udf(T.DoubleType())
def decayed_sum(weight: pd.Series, age: pd.Series, decay: pd.Series) -> float:
    """Grouped aggregate: weights less what their age takes."""
    return float((weight * decay.pow(age)).sum())


def register(spark: SparkSession, baskets: dict[str, DataFrame] | None = None) -> None:
    """Register the functions, and each given transaction table as view ``baskets_<name>`` with its item counts as
    ``items_<name>``."""
    spark.udtf.register("k_subsets", Subsets)
    spark.udtf.register("segments", Segments)
    spark.udtf.register("html_nodes", HtmlNodes)
    spark.udf.register("itemset_key", itemset_key)
    spark.udf.register("elim_items", elim_items)
    spark.udf.register("decayed_sum", decayed_sum)
    for name, tx in (baskets or {}).items():
        tx.createOrReplaceTempView(f"baskets_{name}")
        tx.select("tid", F.explode("items").alias("item")).createOrReplaceTempView(f"items_{name}")
