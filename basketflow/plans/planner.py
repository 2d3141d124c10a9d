"""Choices that depend on the data: sequential or segment form, sizes of segments, what may be broadcast."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from basketflow.functions import itemsets as it
from basketflow.functions.thresholds import Limits, Number

#: Bytes up to which a side of a join may be broadcast.
BROADCAST_BYTES = 64 << 20
#: Transactions that a per-arrival miner sees in one shard, about: some seconds of one task.
ARRIVALS = 10_000


@dataclass(frozen=True)
class Shape:
    """What a planner needs of a stream."""

    n: int
    pairs: int
    longest: int

    @property
    def pairs_each(self) -> float:
        return self.pairs / self.n if self.n else 0.0


def shape(tx: DataFrame) -> Shape:
    row = tx.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(it.pair_count(F.col("items"))), F.lit(0)).alias("x"), F.coalesce(F.max(F.size("items")), F.lit(0)).alias("m")).first()
    return Shape(row["n"], row["x"], row["m"])


def form(s: Shape, theta: Number, eps_rel: Number, worker_bytes: int = 512 << 20) -> str:
    """``sequential`` where a shard's pairs fit a Python worker and segments would be too short to eliminate anything;
    ``segments`` otherwise."""
    limits = Limits.of(theta, eps_rel)
    held = (limits.per_elimination + 1) * max(1.0, s.pairs_each)
    return "sequential" if held * 120 <= worker_bytes and s.n < limits.per_elimination else "segments"


def segment_size(theta: Number, eps_rel: Number, factor: int = 10) -> int:
    """Transactions of a segment: ``factor`` times what one elimination needs at least."""
    return factor * Limits.of(theta, eps_rel).per_elimination


def with_segments(tx: DataFrame, s: Shape, theta: Number, eps_rel: Number) -> DataFrame:
    """``seg`` by a stable hash of tid: as many segments as hold ``segment_size`` transactions each, one at least."""
    parts = max(1, s.n // segment_size(theta, eps_rel))
    return tx.withColumn("seg", F.pmod(F.xxhash64("tid"), F.lit(parts)).cast("int"))


def shards_for(n: int, theta: Number, eps_rel: Number = 1, most: int = 10_000) -> int:
    """Shards of the per-arrival miner for ``n`` transactions: each holds ``segment_size`` of them at least, so that
    eliminations can fire in it, and at most ``ARRIVALS`` where that leaves enough."""
    return max(1, min(most, -(-n // ARRIVALS), n // segment_size(theta, eps_rel)))
