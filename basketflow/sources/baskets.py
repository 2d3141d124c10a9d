"""Transactions: (tid, seq, items), items a sorted array without repeats."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from basketflow.functions.numbering import numbered
from basketflow.session import stored as cut


def build(rows: DataFrame, tid: str = "tid", item: str = "item", seq: Column | None = None, max_len: int | None = None, as_text: bool = True) -> DataFrame:
    """Group (tid, item) rows. Null items are dropped, a tid whose items are all null keeps an empty basket and counts in N.

    ``seq`` is an aggregate that orders the stream (tid where not given). A basket over ``max_len`` is an error: leaving
    items out would break the miners' guarantees.
    """
    kind = F.col(item).cast("string") if as_text else F.col(item)
    tx = rows.groupBy(F.col(tid).alias("tid")).agg((seq if seq is not None else F.first(F.col(tid))).alias("seq"), F.array_sort(F.collect_set(kind)).alias("items"))
    if max_len is not None:
        tx = tx.withColumn("items", F.when(F.size("items") <= max_len, F.col("items")).otherwise(F.raise_error(F.lit(f"a basket holds more than {max_len} items"))))
    return tx.select("tid", F.col("seq"), "items")


def from_arrays(rows: DataFrame, items: str = "items") -> DataFrame:
    """Rows that already hold an array: sorted, repeats and nulls dropped; ``seq`` is the tid."""
    return rows.select("tid", F.col("tid").alias("seq"), F.array_sort(F.array_distinct(F.array_compact(items))).alias("items"))


def hygiene(rows: DataFrame, tid: str = "tid", item: str = "item") -> DataFrame:
    """One row: rows, null items, repeated (tid, item) rows."""
    per = rows.groupBy(tid, item).agg(F.count(F.lit(1)).alias("n"))
    return per.agg(F.sum("n").alias("n_rows"), F.coalesce(F.sum(F.when(F.col(item).isNull(), F.col("n"))), F.lit(0)).alias("null_items"), F.coalesce(F.sum(F.when(F.col(item).isNotNull(), F.col("n") - 1)), F.lit(0)).alias("repeated_items"))


def without_items(tx: DataFrame, stop: list[str]) -> DataFrame:
    return tx.withColumn("items", F.array_except("items", F.array(*[F.lit(s) for s in stop])))


def containing(tx: DataFrame, item: str) -> DataFrame:
    return tx.where(F.array_contains("items", item))


def between_lengths(tx: DataFrame, low: int, high: int) -> DataFrame:
    return tx.where(F.size("items").between(low, high))


def encoded(tx: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(transactions with INT items, dictionary item_id, item). Ids are gapless; no task holds the whole dictionary. A
    transaction is named by all its columns but ``items``."""
    words = cut(tx.select(F.explode("items").alias("item")).distinct())
    dictionary = cut(numbered(words, [], ["item"], "item_id").select(F.col("item_id").cast("int").alias("item_id"), "item"))
    others = [c for c in tx.columns if c != "items"]
    rows = tx.select(*others, F.explode_outer("items").alias("item")).join(dictionary, "item", "left")
    return rows.groupBy(*others).agg(F.array_sort(F.collect_list("item_id")).alias("items")), dictionary


def decoded(itemsets: DataFrame, dictionary: DataFrame) -> DataFrame:
    """``itemset`` of ids back to sorted text items; other columns stay."""
    others = [c for c in itemsets.columns if c != "itemset"]
    keyed = itemsets.withColumn("_key", F.col("itemset"))
    rows = keyed.select(*others, "_key", F.explode("itemset").alias("item_id")).join(dictionary, "item_id")
    return rows.groupBy(*others, "_key").agg(F.array_sort(F.collect_list("item")).alias("itemset")).drop("_key")
