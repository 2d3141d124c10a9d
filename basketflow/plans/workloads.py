"""The experiment workloads on the given tables, each with the SQL of its (tid, item) rows for the oracles."""

from __future__ import annotations

from functools import reduce
from operator import and_

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from basketflow.functions.thresholds import min_count
from basketflow.operators import mining
from basketflow.sources import baskets
from basketflow.sources.readers import table

#: (tid, item) rows of each workload in SQL.
ROWS_SQL = {
    "types": "SELECT l_orderkey AS tid, p_type AS item FROM lineitem JOIN part ON l_partkey = p_partkey",
    "brands": "SELECT l_orderkey AS tid, p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey",
    "parts": "SELECT l_orderkey AS tid, CAST(l_partkey AS VARCHAR) AS item FROM lineitem",
    "words": r"""SELECT doc_id AS tid, UNNEST(regexp_extract_all(lower(text), '[^\x20\x09-\x0D]+')) AS item FROM documents""",
    "user_days": "SELECT user_id * 100000 + datediff('day', DATE '2020-01-01', CAST(ts AS DATE)) AS tid, event_type AS item FROM events",
    "dense": "SELECT vec_id AS tid, 'dim' || lpad(CAST(i AS VARCHAR), 2, '0') || CASE WHEN embedding[i + 1] > 0 THEN '+' ELSE '-' END AS item FROM embeddings, range(64) r(i)",
}


def types(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Order -> part types."""
    return baskets.build(_order_parts(spark, sf_dir).select(F.col("l_orderkey").alias("tid"), F.col("p_type").alias("item")))


def brands(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Order -> brands: the main workload of variable length."""
    return baskets.build(_order_parts(spark, sf_dir).select(F.col("l_orderkey").alias("tid"), F.col("p_brand").alias("item")))


def parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Order -> parts: thousands of items, all pairs rare."""
    return baskets.build(table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("tid"), F.col("l_partkey").alias("item")))


def _order_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").join(table(spark, sf_dir, "part"), F.col("l_partkey") == F.col("p_partkey"))


# Attribute baskets: one transaction for each lineitem row. Rows have no key, so pairs are made inside a row and a row's
# place in the SQL is its row_number; segments are ranges of l_orderkey.
ATTRIBUTES_SQL = "SELECT l_orderkey AS seg_key, 'flag=' || l_returnflag AS a1, 'status=' || l_linestatus AS a2, 'type=' || p_type AS a3, 'brand=' || p_brand AS a4, 'qty=' || CAST(CAST(floor(l_quantity / 10) AS BIGINT) AS VARCHAR) AS a5 FROM lineitem JOIN part ON l_partkey = p_partkey"
NOISE_SQL = "SELECT l_orderkey AS seg_key, 'flag=' || l_returnflag AS a1, 'status=' || l_linestatus AS a2, 'type=' || p_type AS a3, 'qty=' || CAST(CAST(floor(l_quantity / 10) AS BIGINT) AS VARCHAR) AS a4, 'disc=' || CAST(CAST(round(l_discount * 100) AS BIGINT) AS VARCHAR) AS a5, 'supp=' || CAST(l_suppkey AS VARCHAR) AS a6, 'part=' || CAST(l_partkey AS VARCHAR) AS a7 FROM lineitem JOIN part ON l_partkey = p_partkey"


def _labelled(**columns) -> list:
    return [F.concat(F.lit(f"{k}="), v.cast("string")) for k, v in columns.items()]


def attributes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lineitem row -> five attributes: fixed length."""
    band = F.floor(F.col("l_quantity") / 10).cast("long")
    items = _labelled(flag=F.col("l_returnflag"), status=F.col("l_linestatus"), type=F.col("p_type"), brand=F.col("p_brand"), qty=band)
    return _rows(spark, sf_dir, items)


def attributes_noise(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lineitem row -> seven attributes with supplier and part: fixed length, eliminations fire."""
    band, discount = F.floor(F.col("l_quantity") / 10).cast("long"), F.round(F.col("l_discount") * 100).cast("long")
    items = _labelled(flag=F.col("l_returnflag"), status=F.col("l_linestatus"), type=F.col("p_type"), qty=band, disc=discount, supp=F.col("l_suppkey"), part=F.col("l_partkey"))
    return _rows(spark, sf_dir, items)


def _rows(spark: SparkSession, sf_dir: str, items: list) -> DataFrame:
    rows = _order_parts(spark, sf_dir)
    # The same order, without array_sort's comparator where no item is null (nulls go last).
    complete = reduce(and_, [x.isNotNull() for x in items])
    ordered = F.when(complete, F.sort_array(F.array(*items))).otherwise(F.array_sort(F.array(*items)))
    return rows.select(F.monotonically_increasing_id().alias("tid"), F.col("l_orderkey").alias("seq"), ordered.alias("items"))


def words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Document -> all its words in lower case: long, skewed baskets."""
    tokens = F.regexp_extract_all(F.lower("text"), F.lit(r"([^\x20\x09-\x0D]+)"), 1)
    return table(spark, sf_dir, "documents").select(F.col("doc_id").alias("tid"), F.col("doc_id").alias("seq"), F.array_sort(F.array_distinct(tokens)).alias("items"))


def frequent_words(spark: SparkSession, sf_dir: str, theta: str) -> DataFrame:
    """Document -> those of its words that are frequent alone, found by a scan of its own; every document stays. For miners
    that make every pair of a basket: a whole text has up to millions of pairs, nearly all of words that are not frequent."""
    tx = words(spark, sf_dir)
    return mining.narrowed(tx, min_count(theta, tx.count()))[0]


def user_days(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(user, day) -> event types, ordered by time: the stream workload."""
    day = F.datediff(F.to_date("ts"), F.lit("2020-01-01").cast("date"))
    rows = table(spark, sf_dir, "events").select((F.col("user_id") * 100000 + day).alias("tid"), F.col("event_type").alias("item"), F.unix_micros(F.col("ts").cast("timestamp")).alias("at"), "event_id")
    return baskets.build(rows, seq=F.min(F.struct("at", "event_id"))).select("tid", F.col("seq.event_id").alias("seq"), "items")


def dense(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Embedding -> signs of its dimensions: 64 items each."""
    items = F.transform("embedding", lambda x, i: F.concat(F.lit("dim"), F.lpad(i.cast("string"), 2, "0"), F.when(x > 0, "+").otherwise("-")))
    return table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("tid"), F.col("vec_id").alias("seq"), F.array_sort(items).alias("items"))


def dialogues(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversation -> role-tagged first words."""
    rows = table(spark, sf_dir, "conversations").select(F.col("conv_id").alias("tid"), F.concat("role", F.lit(":"), F.lower(F.regexp_extract("text", r"^\s*(\S+)", 1))).alias("item"))
    return baskets.build(rows)


def replayed(tx: DataFrame, times: int) -> DataFrame:
    """A stream as long as ``times`` copies of ``tx``: ids and places are moved on for each copy."""
    copies = tx.select("*", F.explode(F.sequence(F.lit(0), F.lit(times - 1))).alias("r"))
    return copies.select(F.xxhash64("tid", "r").alias("tid"), (F.col("seq") + F.col("r").cast("long") * (1 << 40)).alias("seq"), "items")


# Item streams.
def event_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").select(F.col("event_id").alias("pos"), F.col("event_type").alias("item"))


def suppliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Suppliers in the order of their lineitem rows; a place is a number made of the order's columns."""
    return table(spark, sf_dir, "lineitem").select((F.col("l_orderkey") * 8 + F.col("l_linenumber")).alias("pos"), F.col("l_suppkey").cast("string").alias("item"))


def brand_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _order_parts(spark, sf_dir).select((F.col("l_orderkey") * 8 + F.col("l_linenumber")).alias("pos"), F.col("p_brand").alias("item"))


def word_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All words of all documents: the skewed item stream."""
    tokens = F.regexp_extract_all(F.lower("text"), F.lit(r"([^\x20\x09-\x0D]+)"), 1)
    return table(spark, sf_dir, "documents").select((F.col("doc_id") * (1 << 24)).alias("base"), F.posexplode(tokens).alias("at", "item")).select((F.col("base") + F.col("at")).alias("pos"), "item")


ITEMS_SQL = {
    "event_types": "SELECT event_id AS pos, event_type AS item FROM events",
    "suppliers": "SELECT l_orderkey * 8 + l_linenumber AS pos, CAST(l_suppkey AS VARCHAR) AS item FROM lineitem",
    "brands": "SELECT l_orderkey * 8 + l_linenumber AS pos, p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey",
    "words": r"SELECT doc_id * 16777216 + 0 AS pos, UNNEST(regexp_extract_all(lower(text), '[^\x20\x09-\x0D]+')) AS item FROM documents",
}
