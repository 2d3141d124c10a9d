"""Gapless numbers without a global sort."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from basketflow.session import stored as cut


def numbered(df: DataFrame, groups: list[str], order: list[str], name: str, buckets: int = 1024) -> DataFrame:
    """Numbers from 0 in each group: hash buckets of ``order`` are numbered apart and moved by the sizes of those before.

    ``df`` is read twice and must be the same both times. The numbers follow no order but are gapless and repeatable.
    """
    dealt = df.withColumn("_b", F.pmod(F.xxhash64(*order), F.lit(buckets)))
    sizes = dealt.groupBy(*groups, "_b").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy(*(groups or [F.lit(0)])).orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sizes.select(*groups, "_b", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_o"))
    inside = Window.partitionBy(*groups, "_b").orderBy(*order)
    return dealt.join(offsets, [*groups, "_b"]).withColumn(name, (F.col("_o") + F.row_number().over(inside) - 1).cast("long")).drop("_b", "_o")


def placed(df: DataFrame, order: list[str], name: str = "place", first: int = 1) -> DataFrame:
    """``name``: the place of each row in the order of ``order``, gapless from ``first``, without one task for all rows.

    Rows are dealt by ranges and written; a range is numbered by itself and moved by the sizes of the ranges before it.
    """
    ranged = cut(df.repartitionByRange(*order).withColumn("_p", F.spark_partition_id()))
    sizes = ranged.groupBy("_p").agg(F.count(F.lit(1)).alias("_n"))
    # A row for each partition.
    before = Window.partitionBy(F.lit(0)).orderBy("_p").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sizes.select("_p", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_o"))
    inside = Window.partitionBy("_p").orderBy(*order)
    return ranged.join(F.broadcast(offsets), "_p").withColumn(name, (F.col("_o") + F.row_number().over(inside) + (first - 1)).cast("long")).drop("_p", "_o")
