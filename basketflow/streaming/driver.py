"""Mining live streams: baskets from event time, segment elimination in micro-batches, a stateful per-arrival miner."""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StreamingQuery
from pyspark.sql.types import LongType, StringType, StructField, StructType

from basketflow.functions.thresholds import Limits, Number
from basketflow.operators import mining
from basketflow.operators.elimination import EliminationMiner
from basketflow.session import stored as cut


def tumbling_baskets(events: DataFrame, key: str, item: str, width: str, watermark: str, ts: str = "ts") -> DataFrame:
    """(tid, ts, items): the items of each key in each event-time window, once the watermark has passed it."""
    grouped = events.withWatermark(ts, watermark).groupBy(F.window(ts, width).alias("w"), F.col(key).alias("key"))
    return grouped.agg(F.array_sort(F.collect_set(item)).alias("items")).select(F.xxhash64("key", "w.start").alias("tid"), F.col("w.start").alias("ts"), "items")


def session_baskets(events: DataFrame, key: str, item: str, gap: str, watermark: str, ts: str = "ts") -> DataFrame:
    """(tid, ts, items): the items of each key's sessions, which a silence of ``gap`` ends."""
    grouped = events.withWatermark(ts, watermark).groupBy(F.session_window(ts, gap).alias("w"), F.col(key).alias("key"))
    return grouped.agg(F.array_sort(F.collect_set(item)).alias("items")).select(F.xxhash64("key", "w.start").alias("tid"), F.col("w.start").alias("ts"), "items")


def without_repeats(events: DataFrame, key: str, watermark: str, ts: str = "ts") -> DataFrame:
    """Events once each, repeats within the watermark dropped."""
    return events.withWatermark(ts, watermark).dropDuplicatesWithinWatermark([key])


def mine_batches(baskets: DataFrame, path: str, checkpoint: str, theta: Number, eps_rel: Number, max_k: int | None = None, parts: int = 1, keep_one_in: int = 1) -> StreamingQuery:
    """Each micro-batch is one or more segments of the elimination miner; its summary is written under its batch id, so a batch
    that runs again after a failure overwrites only itself. ``keep_one_in`` sheds load by hash (the guarantee then holds for
    the kept part only, which the summary records)."""

    def write(batch: DataFrame, batch_id: int) -> None:
        tx = batch if keep_one_in == 1 else batch.where(F.pmod(F.xxhash64("tid"), F.lit(keep_one_in)) == 0)
        tx = cut(tx.withColumn("seg", F.pmod(F.xxhash64("tid"), F.lit(parts)).cast("int")))
        summary, _ = mining.segments(tx, theta, eps_rel, max_k=max_k, items_first=False, alone=False)
        summary.itemsets.write.mode("overwrite").parquet(f"{path}/itemsets/batch_id={batch_id}")
        summary.meta.select(F.col("n").cast("long").alias("n"), F.col("c").cast("long").alias("c"), F.lit(keep_one_in).alias("one_in")).write.mode("overwrite").parquet(f"{path}/meta/batch_id={batch_id}")

    return baskets.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def merged(spark: SparkSession, path: str, theta: Number, eps_rel: Number) -> mining.Summary:
    """The summary of all batches written so far: counts, n and c add up."""
    sets = spark.read.parquet(f"{path}/itemsets").groupBy("level", "itemset").agg(F.sum("cnt").alias("cnt"))
    meta = spark.read.parquet(f"{path}/meta").agg(F.sum("n").alias("n"), F.sum("c").alias("c"))
    return mining.Summary(sets, meta, Limits.of(theta, eps_rel))


OUTPUT = StructType([StructField("shard", LongType()), StructField("n", LongType()), StructField("c", LongType()), StructField("level", LongType()), StructField("itemset", StringType()), StructField("cnt", LongType())])


class ShardMiner(StatefulProcessor):
    """The per-arrival miner of one shard; its lattice, buffer and counters live in the state store between batches."""

    def __init__(self, theta: str, eps_rel: str, max_k: int | None = None):
        self.theta, self.eps_rel, self.max_k = theta, eps_rel, max_k

    def init(self, handle) -> None:
        self.handle = handle
        self.state = handle.getValueState("miner", "state binary")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        held = self.state.get() if self.state.exists() else None
        miner = pickle.loads(bytes(held[0])) if held else EliminationMiner(Limits.of(self.theta, self.eps_rel), max_k=self.max_k)
        for pdf in rows:
            for items in pdf.sort_values(["seq", "tid"])["items"]:
                miner.add(list(items))
        self.state.update((pickle.dumps(miner),))
        told = pickle.loads(pickle.dumps(miner))  # the answer flushes a copy, the stream goes on with its buffer
        told.flush(alone=False)
        found = told.answer()
        yield pd.DataFrame([(key[0], told.n, told.c, len(s), "|".join(s), v) for s, v in found.items()], columns=[f.name for f in OUTPUT])

    def close(self) -> None:
        pass


def mine_stateful(baskets: DataFrame, theta: str, eps_rel: str, shards: int, max_k: int | None = None) -> DataFrame:
    """A streaming DataFrame of answers, one set of rows for each shard and batch that brought it arrivals (update mode)."""
    dealt = baskets.withColumn("shard", F.pmod(F.xxhash64("tid"), F.lit(shards)))
    return dealt.groupBy("shard").transformWithStateInPandas(ShardMiner(theta, eps_rel, max_k), outputStructType=OUTPUT, outputMode="Update", timeMode="None")


def latest_summary(versions: DataFrame, queries: DataFrame) -> DataFrame:
    """As-of join: for each query time the last summary version at or before it. versions: (at, version); queries: (qid, at)."""
    from pyspark.sql.window import Window

    both = versions.select("at", "version", F.lit(None).cast("long").alias("qid")).unionByName(queries.select("at", F.lit(None).cast("long").alias("version"), "qid"))
    order = Window.orderBy("at", F.col("qid").isNotNull()).rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("version", F.last("version", ignorenulls=True).over(order)).where("qid IS NOT NULL").select("qid", "at", "version")


def purchases_after_signup(events: DataFrame, within: str, watermark: str) -> DataFrame:
    """Stream-stream interval join: purchases of a user within an interval after a signup."""
    a = events.where("event_type = 'signup'").select(F.col("user_id").alias("u"), F.col("ts").alias("signup_ts")).withWatermark("signup_ts", watermark)
    b = events.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("purchase_ts"), "event_id").withWatermark("purchase_ts", watermark)
    return b.join(a, F.expr(f"u = user_id AND purchase_ts >= signup_ts AND purchase_ts <= signup_ts + INTERVAL {within}")).select("event_id", "user_id", "signup_ts", "purchase_ts")
