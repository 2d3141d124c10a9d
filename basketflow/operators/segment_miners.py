"""One-pass itemset miners that work on segments: lossy counting, the false-negative miner; on-line intervals."""

from __future__ import annotations

from itertools import combinations
from math import ceil

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from basketflow.functions.thresholds import Number, chernoff_error, chernoff_observations, fraction, min_count, support_level
from basketflow.operators import exact, mining
from basketflow.operators.items import _folded
from basketflow.operators.lossy_miner import LossyMiner
from basketflow.session import stored as cut


def lossy_itemsets(tx: DataFrame, theta: Number, eps_abs: Number, k: int = 1, max_k: int | None = None, prune: bool = True) -> DataFrame:
    """Lossy segment counting of itemsets without order: ``seg`` numbers segments of k * ceil(1 / eps) transactions from 0.

    Only the counts over k of each segment are added up: at most k are lost in each. With ``prune`` an entry whose count and
    possible loss fall to segments * k is forgotten until it is over k in a segment again. Returns (level, itemset, cnt,
    cnt_upper) with cnt at theta - eps or more.
    """
    n = tx.agg(F.count(F.lit(1)).alias("n"), (F.max("seg") + 1).alias("segments"))
    limits = tx.select("seg").distinct().select("seg", F.lit(k).alias("limit"))
    local = exact.local_frequent(cut(tx), limits, max_k)
    return _folded(local, n, theta, eps_abs, k, prune, "itemset").select(F.size("itemset").alias("level"), "itemset", "cnt", "cnt_upper")


_LOSSY = pa.schema([("kind", pa.string()), ("shard", pa.int32()), ("itemset", pa.list_(pa.string())), ("cnt", pa.int64()), ("missed", pa.int64()), ("n", pa.int64()), ("segments", pa.int64()), ("buffered", pa.int64()), ("counted", pa.int64()), ("entries", pa.int64()), ("stored", pa.int64())])
_LOSSY_DDL = "kind string, shard int, itemset array<string>, cnt long, missed long, n long, segments long, buffered long, counted long, entries long, stored long"


def lossy_shards(tx: DataFrame, eps_abs: Number, k: int = 1, max_k: int | None = None, shards: int = 1, prune: bool = True, on_disk: bool = False, times: int | None = None) -> DataFrame:
    """Lossy segment counting with its summary, in the order of ``seq`` in each shard (stable hash of tid): a row of kind set
    for each entry (cnt, and at most ``missed`` before it was entered), and a row of kind meta for each shard with n, segments
    and the most items buffered, sets counted in a segment, entries held, and bytes of the summary written between segments.
    ``times``: on so many copies of the stream, made where they are mined (``mining._blocks``)."""
    size = k * ceil(1 / fraction(eps_abs))

    def rows_of(miner, shard, name=list):
        miner.close()
        rows = [{"kind": "meta", "shard": shard, "n": miner.n, "segments": miner.segments, "buffered": miner.peak_buffer, "counted": miner.peak_counted, "entries": miner.peak_entries, "stored": miner.peak_stored}]
        rows += [{"kind": "set", "shard": shard, "itemset": name(s), "cnt": c, "missed": m} for s, (c, m) in miner.held.items()]
        for at in range(0, len(rows), 10_000):
            yield pa.RecordBatch.from_pylist(rows[at : at + 10_000], schema=_LOSSY)

    if times is not None:
        blocks, width = mining._blocks(tx, shards, times)

        def replay(batches):
            for block, parts, names in mining._packed_blocks(batches):
                for shard in range(block * width, min((block + 1) * width, shards)):
                    # Named as the summary names them: its bytes are those of the items' names.
                    miner = LossyMiner(size, k, max_k, prune, on_disk, names)
                    for place in range(shard, shard + times):
                        if place in parts:
                            miner.extend(parts[place].rows)
                    parts.pop(shard, None)
                    if miner.n:
                        yield from rows_of(miner, shard, lambda s: [names[x] for x in s])  # noqa: B023

        return cut(blocks.mapInArrow(replay, _LOSSY_DDL))

    def mine(batches):
        miner, shard = None, None

        def close():
            yield from rows_of(miner, shard)

        for b in batches:
            for own, items in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                if own != shard:
                    if miner is not None:
                        yield from close()
                    miner, shard = LossyMiner(size, k, max_k, prune, on_disk), own
                miner.add(tuple(items))
        if miner is not None:
            yield from close()

    dealt = tx.select(F.pmod(F.xxhash64("tid"), F.lit(shards)).cast("int").alias("shard"), "seq", "tid", F.col("items").cast("array<string>").alias("items"))
    ordered = dealt.repartition(shards, "shard").sortWithinPartitions("shard", "seq", "tid").select("shard", "items")
    return cut(ordered.mapInArrow(mine, _LOSSY_DDL))


def lossy_answer(run: DataFrame, theta: Number, eps_abs: Number, k: int = 1) -> DataFrame:
    """(level, itemset, cnt, cnt_upper) at theta - eps or more from the shards of ``lossy_shards``: counts add up, and a shard
    that doesn't hold a set may have lost k of it in each of its segments."""
    meta = run.where("kind = 'meta'")
    row = meta.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.coalesce(F.sum("segments"), F.lit(0)).alias("segments")).first()
    sets = run.where("kind = 'set'").join(meta.select("shard", F.col("segments").alias("own")), "shard")
    sums = sets.groupBy("itemset").agg(F.sum("cnt").alias("cnt"), F.sum(F.col("missed") - F.col("own") * k).alias("less"))
    least = max(1, min_count(fraction(theta) - fraction(eps_abs), row["n"], "ge"))
    return sums.where(F.col("cnt") >= least).select(F.size("itemset").alias("level"), "itemset", "cnt", (F.col("cnt") + row["segments"] * k + F.col("less")).alias("cnt_upper"))


def false_negative_itemsets(tx: DataFrame, theta: Number, delta: Number, k: int = 1, max_k: int | None = None) -> DataFrame:
    """Sets over (theta - eps) of their segment (``seg``, of k * n0 transactions) are added up and reported at theta or more:
    no false positives; counts are lower bounds. eps is Chernoff's for k * n0 observations."""
    size = k * chernoff_observations(theta, delta)
    lowered = float(fraction(theta)) - chernoff_error(theta, delta, size)
    sizes = tx.groupBy("seg").agg(F.count(F.lit(1)).alias("n"))
    limits = cut(sizes.select("seg", (F.col("n") * lowered).alias("limit")))
    least = min_count(support_level(theta), tx.count(), "ge")
    found = exact.local_frequent(cut(tx), limits, max_k)
    return exact.with_level(found.groupBy("itemset").agg(F.sum("cnt").alias("cnt")).where(F.col("cnt") >= least))


class OnlineIntervals:
    """Counts since insertion and the most that may have been missed before, for every set whose subsets may all be frequent."""

    def __init__(self, theta: Number, max_k: int | None = None):
        self.theta, self.max_k, self.n = float(fraction(theta)), max_k, 0
        self.cells: dict[tuple, list[int]] = {}  # count since insertion, arrival at insertion, most missed

    def add(self, items: tuple) -> None:
        self.n += 1
        new = []
        for k in range(1, (self.max_k or len(items)) + 1):
            if k > len(items):
                break
            for s in combinations(items, k):
                cell = self.cells.get(s)
                if cell is not None:
                    cell[0] += 1
                elif k == 1:
                    new.append((s, 0))
                else:
                    below = [self.cells.get(s[:i] + s[i + 1 :]) for i in range(k)]
                    if all(c is not None and c[1] < self.n and c[0] + c[2] >= self.theta * self.n for c in below):
                        # Before this arrival the set can't have been seen more often than its subsets, nor than theta allowed.
                        new.append((s, max(0, min(c[0] + c[2] for c in below) - 1)))
        for s, missed in new:
            self.cells[s] = [1, self.n, missed]

    def prune(self) -> None:
        gone = {s for s, c in self.cells.items() if len(s) > 1 and c[0] + c[2] < self.theta * self.n}
        self.cells = {s: c for s, c in self.cells.items() if s not in gone}


def online_intervals(tx: DataFrame, theta: Number, max_k: int | None = None, every: int = 500, shards: int = 1) -> DataFrame:
    """(level, itemset, cnt, cnt_upper): support lies between. In each shard (stable hash of tid) one pass in the order of
    ``seq``; sets that can't be frequent there are pruned each ``every`` arrivals. A set over theta of all is over theta of
    some shard; a shard that doesn't report a set has at most theta of its arrivals with it. A second pass
    (``exact.recount``) makes the answer exact."""
    limit = support_level(theta)

    def run(batches):
        m, shard = None, None

        def close():
            m.prune()
            rows = [(list(s), c[0], c[0] + c[2]) for s, c in m.cells.items() if c[0] + c[2] > m.theta * m.n]
            rows.append((None, m.n, m.n * limit.numerator // limit.denominator))
            yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.list_(pa.string())), pa.array([r[1] for r in rows], pa.int64()), pa.array([r[2] for r in rows], pa.int64()), pa.array([shard] * len(rows), pa.int32())], ["itemset", "cnt", "cnt_upper", "shard"])

        for b in batches:
            for own, items in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                if own != shard:
                    if m is not None:
                        yield from close()
                    m, shard = OnlineIntervals(theta, max_k), own
                m.add(tuple(items))
                if m.n % every == 0:
                    m.prune()
        if m is not None:
            yield from close()

    dealt = tx.select(F.pmod(F.xxhash64("tid"), F.lit(shards)).cast("int").alias("shard"), "seq", "tid", F.col("items").cast("array<string>").alias("items"))
    ordered = dealt.repartition(shards, "shard").sortWithinPartitions("shard", "seq", "tid").select("shard", "items")
    out = cut(ordered.mapInArrow(run, "itemset array<string>, cnt long, cnt_upper long, shard int"))
    n, most = out.where("itemset IS NULL").agg(F.coalesce(F.sum("cnt"), F.lit(0)), F.coalesce(F.sum("cnt_upper"), F.lit(0))).first()
    own = out.where("itemset IS NULL").select("shard", F.col("cnt_upper").alias("most"))
    sums = out.where("itemset IS NOT NULL").join(own, "shard").groupBy("itemset").agg(F.sum("cnt").alias("cnt"), F.sum(F.col("cnt_upper") - F.col("most")).alias("more"))
    told = sums.select(F.size("itemset").alias("level"), "itemset", "cnt", (F.lit(most) + F.col("more")).alias("cnt_upper"))
    return told.where(F.col("cnt_upper") >= min_count(limit, n))
