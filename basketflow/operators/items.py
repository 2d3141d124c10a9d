"""Frequent items: exact, majority, group elimination with and without bound, lossy, false-negative, sampled and sketched."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from basketflow.functions import itemsets as it
from basketflow.functions.thresholds import Limits, Number, chernoff_error, chernoff_observations, fraction, max_missed, min_count, pairs, support_level
from basketflow.operators.elimination import eliminate_items
from basketflow.session import stored as cut


def exact_frequent(items: DataFrame, theta: Number, boundary: str = "gt") -> DataFrame:
    """(item, cnt): all distinct items are counted, O(n distinct)."""
    least = min_count(support_level(theta), items.count(), boundary)
    return items.groupBy("item").agg(F.count(F.lit(1)).alias("cnt")).where(F.col("cnt") >= least)


def majority_candidate(items: DataFrame) -> DataFrame:
    """At most one row (item, net): pair cancellation in each partition, then over the partitions' (candidate, net) pairs."""

    def cancel(batches):
        held, net = None, 0
        for b in batches:
            for x in b.column(0).to_pylist():
                if net == 0:
                    held, net = x, 1
                else:
                    net += 1 if x == held else -1
        if net:
            yield pa.RecordBatch.from_arrays([pa.array([held], pa.string()), pa.array([net], pa.int64())], ["item", "net"])

    parts = items.select(F.col("item").cast("string").alias("item")).where("item IS NOT NULL").mapInArrow(cancel, "item string, net long")
    gathered = parts.agg(F.collect_list(F.struct("item", "net")).alias("all"))  # one entry for each partition
    nothing = F.struct(F.lit(None).cast("string").alias("item"), F.lit(0).cast("long").alias("net"))

    def meet(a, x):
        same = a["item"].eqNullSafe(x["item"])
        return F.when(same, F.struct(a["item"].alias("item"), (a["net"] + x["net"]).alias("net"))).when(a["net"] >= x["net"], F.struct(a["item"].alias("item"), (a["net"] - x["net"]).alias("net"))).otherwise(F.struct(x["item"].alias("item"), (x["net"] - a["net"]).alias("net")))

    return gathered.select(F.aggregate("all", nothing, meet).alias("r")).select("r.item", "r.net").where("net > 0")


def majority(items: DataFrame) -> DataFrame:
    """(item, cnt) of the item with over half of all occurrences, if there is one: a second pass verifies the candidate."""
    candidate = majority_candidate(items).select("item")
    typed = items.select(F.col("item").cast("string").alias("item"))
    total = typed.agg(F.count(F.lit(1)).alias("n"))
    counted = typed.join(F.broadcast(candidate), "item").groupBy("item").agg(F.count(F.lit(1)).alias("cnt"))
    return counted.crossJoin(F.broadcast(total)).where("2 * cnt > n").select("item", "cnt")


def eliminate(items: DataFrame, theta: Number, shards: int = 1, limit: int | None = None) -> tuple[DataFrame, DataFrame]:
    """Group elimination at ``theta`` in each shard of the stream: ((item, cnt) lower bounds, one row (n, c))."""
    limit = limit or Limits.of(theta).per_elimination
    return _eliminated(items, limit, shards)


def _eliminated(items: DataFrame, limit: int, shards: int) -> tuple[DataFrame, DataFrame]:
    def run(batches):
        seen = [0]

        def stream():
            for b in batches:
                seen[0] += b.num_rows
                yield from b.column(0).to_pylist()

        held, c = eliminate_items(stream(), limit)
        names, counts = [*held, None], [*held.values(), None]
        extra = pa.array([None] * len(held) + [seen[0]], pa.int64()), pa.array([None] * len(held) + [c], pa.int64())
        yield pa.RecordBatch.from_arrays([pa.array(names, pa.string()), pa.array(counts, pa.int64()), *extra], ["item", "cnt", "n", "c"])

    typed = items.select("pos", F.col("item").cast("string").alias("item")).where("item IS NOT NULL")
    dealt = typed.repartition(shards, F.pmod(F.xxhash64("pos"), F.lit(shards))).sortWithinPartitions("pos", "item").select("item")
    rows = cut(dealt.mapInArrow(run, "item string, cnt long, n long, c long"))
    held = rows.where("item IS NOT NULL").groupBy("item").agg(F.sum("cnt").alias("cnt"))
    return held, rows.where("item IS NULL").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.coalesce(F.sum("c"), F.lit(0)).alias("c"))


def eliminate_bounded(items: DataFrame, theta: Number, eps_rel: Number, shards: int = 1, boundary: str = "gt") -> tuple[DataFrame, DataFrame]:
    """Group elimination at theta * eps, reported over theta * N - c: ((item, cnt, cnt_upper), (n, c))."""
    limits = Limits.of(theta, eps_rel, boundary)
    held, meta = _eliminated(items, limits.per_elimination, shards)
    row = meta.first()
    least = max(limits.keep(row["n"], row["c"]), 1)
    return held.where(F.col("cnt") >= least).select("item", "cnt", (F.col("cnt") + row["c"]).alias("cnt_upper")), meta


def eliminate_segments(items: DataFrame, theta: Number, eps_rel: Number, boundary: str = "gt") -> DataFrame:
    """The same bound without any order: exact counts in each segment (column ``seg``), less the m-th largest, added up.

    Returns (item, cnt, cnt_upper); DataFrame operations only.
    """
    limits = Limits.of(theta, eps_rel, boundary)
    counts = items.groupBy("seg", "item").agg(F.count(F.lit(1)).alias("cnt"))
    histogram = counts.groupBy("seg", "cnt").agg(F.count(F.lit(1)).alias("sets"))
    down = Window.partitionBy("seg").orderBy(F.desc("cnt")).rowsBetween(Window.unboundedPreceding, 0)
    c_g = histogram.withColumn("sets", F.sum("sets").over(down)).where(F.col("sets") >= limits.per_elimination).groupBy("seg").agg(F.max("cnt").alias("c_g"))
    reduced = counts.join(c_g, "seg", "left").select("item", "cnt", F.coalesce("c_g", F.lit(0)).alias("c_g")).where("cnt > c_g").groupBy("item").agg(F.sum(F.col("cnt") - F.col("c_g")).alias("cnt"))
    num, den = limits.theta.numerator, limits.theta.denominator
    level = F.col("n") * num
    least = (F.floor(level / den) + 1) if boundary == "gt" else F.ceil(level / den)
    meta = items.agg(F.count(F.lit(1)).alias("n")).crossJoin(c_g.agg(F.coalesce(F.sum("c_g"), F.lit(0)).alias("c")))
    return reduced.crossJoin(F.broadcast(meta)).where(F.col("cnt") >= F.greatest(least - F.col("c"), F.lit(1))).select("item", "cnt", (F.col("cnt") + F.col("c")).alias("cnt_upper"))


def verify(items: DataFrame, candidates: DataFrame, theta: Number, boundary: str = "gt") -> DataFrame:
    """The second pass: exact counts of candidate items, those that are frequent."""
    least = min_count(support_level(theta), items.count(), boundary)
    return items.join(candidates.select("item"), "item", "left_semi").groupBy("item").agg(F.count(F.lit(1)).alias("cnt")).where(F.col("cnt") >= least)


def eliminate_ksets(tx: DataFrame, theta: Number, k: int, txn_len: int, shards: int = 1) -> tuple[DataFrame, DataFrame]:
    """k-itemsets of fixed-length transactions by eliminating ceil(1/theta) * C(length, k) different sets together."""
    wrong = tx.where(F.size("items") != txn_len).limit(1).count()
    if wrong:
        raise ValueError(f"not all transactions have {txn_len} items")
    limit = Limits.of(theta).per_elimination * math.comb(txn_len, k)
    sets = tx.select(F.col("tid").alias("pos"), F.explode(it.subsets(F.col("items"), k)).alias("s")).select("pos", it.canonical(F.col("s")).alias("item"))
    return _eliminated(sets, limit, shards)


def segmented(items: DataFrame, size: int, order: str = "pos") -> DataFrame:
    """``seg``: the segment of ``size`` rows in which each row falls, for streams whose ``order`` is gapless from 0."""
    return items.withColumn("seg", F.floor(F.col(order) / size))


def lossy(items: DataFrame, theta: Number, eps_abs: Number, k: int = 1, prune: bool = True) -> DataFrame:
    """Lossy segment counting of items; ``seg`` numbers segments of k * ceil(1 / eps) rows from 0.

    Counts over k in a segment are added up (at most k are lost in each). With ``prune`` an entry whose count and possible loss
    fall to segments * k is forgotten until it is seen again; the fold over an item's segments is one SQL aggregate.
    Returns (item, cnt, cnt_upper) with cnt at theta - eps or more.
    """
    local = items.groupBy("seg", "item").agg(F.count(F.lit(1)).alias("cnt")).where(F.col("cnt") > k)
    n = items.agg(F.count(F.lit(1)).alias("n"), (F.max("seg") + 1).alias("segments"))
    return _folded(local, n, theta, eps_abs, k, prune, "item")


def _folded(local: DataFrame, n: DataFrame, theta: Number, eps_abs: Number, k: int, prune: bool, key: str) -> DataFrame:
    history = local.groupBy(key).agg(F.sort_array(F.collect_list(F.struct(F.col("seg").cast("long").alias("seg"), "cnt"))).alias("h")).crossJoin(F.broadcast(n))
    start = F.struct(F.lit(0).cast("long").alias("cnt"), F.lit(0).cast("long").alias("missed"))

    def step(a, x):
        gone = F.lit(prune) & (a["cnt"] + a["missed"] <= x["seg"] * k)
        return F.struct((F.when(gone, F.lit(0)).otherwise(a["cnt"]) + x["cnt"]).cast("long").alias("cnt"), F.when(gone, x["seg"] * k).otherwise(a["missed"]).cast("long").alias("missed"))

    level = fraction(theta) - fraction(eps_abs)
    least = F.ceil(F.col("n") * level.numerator / level.denominator)
    folded = history.select(key, "n", "segments", F.aggregate("h", start, step).alias("f"))
    held = folded.where((F.lit(not prune)) | (F.col("f.cnt") + F.col("f.missed") > F.col("segments") * k))
    return held.where(F.col("f.cnt") >= least).select(key, F.col("f.cnt").alias("cnt"), (F.col("f.cnt") + F.col("segments") * k).cast("long").alias("cnt_upper"))


class FalseNegativeMiner:
    """The false-negative miner of one shard on items as numbers (places in a dictionary), many arrivals at a time.

    A prune can only come when more than ``n0`` items are held: arrivals before that are added up at once.
    """

    def __init__(self, theta: Number, delta: Number):
        self.theta, self.delta = theta, delta
        self.t, self.n0 = float(fraction(theta)), chernoff_observations(theta, delta)
        self.counts, self.n, self.n_held = np.zeros(0, np.int64), 0, 0

    def extend(self, codes: np.ndarray, known: int) -> None:
        """The next arrivals; ``known``: the size of the dictionary by now."""
        if known > len(self.counts):
            self.counts = np.concatenate((self.counts, np.zeros(max(known, 2 * len(self.counts)) - len(self.counts), np.int64)))
        at = 0
        while at < len(codes):
            room = self.n0 + 1 - self.n_held
            part = codes[at : at + max(room, 1 << 14)]
            unseen = np.flatnonzero(self.counts[part] == 0)
            # The places where an item is held that was not: the first of each.
            places = np.sort(unseen[np.unique(part[unseen], return_index=True)[1]])
            full = len(places) >= room
            if full:
                part, places = part[: places[room - 1] + 1], places[:room]
            np.add.at(self.counts, part, 1)
            self.n += len(part)
            self.n_held += len(places)
            at += len(part)
            if full:
                least = (self.t - chernoff_error(self.theta, self.delta, self.n)) * self.n
                self.counts[self.counts < least] = 0
                self.n_held = int(np.count_nonzero(self.counts))

    def held(self) -> tuple[np.ndarray, np.ndarray]:
        codes = np.flatnonzero(self.counts)
        return codes, self.counts[codes]


def false_negative_each(items: DataFrame, theta: Number, deltas: list, shards: int = 1) -> DataFrame:
    """(delta, item, cnt) of the false-negative miner for several ``deltas``, whose miners take the same pass over the stream
    in the order of ``pos``. ``delta`` as text. Several shards (stable hash of pos) may share a task."""
    tasks = min(shards, max(32, -(-shards // 32)))

    def run(batches):
        words: dict = {}
        names: list = []
        shard, miners = None, []

        def close():
            for d, m in zip(deltas, miners, strict=True):
                codes, counts = m.held()
                yield pa.RecordBatch.from_arrays([pa.array([str(d)] * len(codes), pa.string()), pa.array([names[c] for c in codes.tolist()], pa.string()), pa.array(counts, pa.int64())], ["delta", "item", "cnt"])

        for b in batches:
            column = b.column(1).dictionary_encode(null_encoding="encode")
            for x in column.dictionary.to_pylist():
                if x not in words:
                    words[x] = len(names)
                    names.append(x)
            codes = np.array([words[x] for x in column.dictionary.to_pylist()], np.int64)[column.indices.to_numpy(zero_copy_only=False)]
            owner = b.column(0).to_numpy()
            edges = [0, *(np.flatnonzero(np.diff(owner)) + 1).tolist(), len(owner)]
            for i, j in zip(edges, edges[1:], strict=False):
                if i == j:
                    continue
                if owner[i] != shard:
                    if miners:
                        yield from close()
                    shard, miners = owner[i], [FalseNegativeMiner(theta, d) for d in deltas]
                for m in miners:
                    m.extend(codes[i:j], len(names))
        if miners:
            yield from close()

    least = min_count(support_level(theta), items.count(), "ge")
    shard = F.pmod(F.xxhash64("pos"), F.lit(shards)).cast("int")
    dealt = items.select(shard.alias("shard"), "pos", F.col("item").cast("string").alias("item")).repartition(tasks, "shard").sortWithinPartitions("shard", "pos", "item").select("shard", "item")
    return dealt.mapInArrow(run, "delta string, item string, cnt long").groupBy("delta", "item").agg(F.sum("cnt").alias("cnt")).where(F.col("cnt") >= least)


def false_negative(items: DataFrame, theta: Number, delta: Number, shards: int = 1) -> DataFrame:
    """The false-negative miner of items: counts are dropped below theta - eps_n when more than n0 are held; reported at theta
    or more, so nothing infrequent is reported. (item, cnt), counts are lower bounds."""
    return false_negative_each(items, theta, [delta], shards).select("item", "cnt")


def sticky_sample(items: DataFrame, theta: Number, eps_abs: Number, delta: Number, seed: int = 1, shards: int = 1) -> DataFrame:
    """Sticky sampling: a new item is held with a falling probability; held items are counted. (item, cnt) at theta - eps or more."""
    span = math.ceil(math.log(1 / (float(fraction(theta)) * float(fraction(delta)))) / float(fraction(eps_abs)))

    def run(batches):
        rng, held, rate, left = np.random.default_rng(seed), {}, 1, 2 * span
        for b in batches:
            for x in b.column(0).to_pylist():
                if left == 0:
                    rate, left = rate * 2, rate * 2 * span
                    for k in list(held):
                        lost = int(rng.geometric(0.5)) - 1
                        held[k] -= lost
                        if held[k] <= 0:
                            del held[k]
                left -= 1
                if x in held:
                    held[x] += 1
                elif rate == 1 or rng.random() * rate < 1:
                    held[x] = 1
        yield pa.RecordBatch.from_arrays([pa.array(list(held), pa.string()), pa.array(list(held.values()), pa.int64())], ["item", "cnt"])

    level = fraction(theta) - fraction(eps_abs)
    least = max(1, min_count(level, items.count(), "ge"))
    dealt = items.select("pos", F.col("item").cast("string").alias("item")).repartition(shards, F.pmod(F.xxhash64("pos"), F.lit(shards))).sortWithinPartitions("pos", "item").select("item")
    return dealt.mapInArrow(run, "item string, cnt long").groupBy("item").agg(F.sum("cnt").alias("cnt")).where(F.col("cnt") >= least)


def sketch(items: DataFrame, eps: float, conf: float, kind: str = "count_min", seed: int = 1) -> tuple[DataFrame, int, int]:
    """A grid of counters (row, bucket, v), its rows and buckets; grids of parts of a stream add up. ``count_sketch`` signs."""
    rows = max(1, math.ceil(math.log(1 / (1 - conf)))) | (kind == "count_sketch")  # an odd number has a middle one
    buckets = math.ceil(math.e / eps)
    signed = F.when(F.pmod(F.xxhash64("item", "row", F.lit(seed + 1)), F.lit(2)) == 0, 1).otherwise(-1) if kind == "count_sketch" else F.lit(1)
    distinct = items.groupBy("item").agg(F.count(F.lit(1)).alias("cnt"))  # counters are linear: one update for each item and task
    cells = distinct.select("item", "cnt", F.explode(F.sequence(F.lit(0), F.lit(rows - 1))).alias("row"))
    placed = cells.select("row", F.pmod(F.xxhash64("item", "row", F.lit(seed)), F.lit(buckets)).alias("bucket"), (F.col("cnt") * signed).alias("v"))
    return placed.groupBy("row", "bucket").agg(F.sum("v").alias("v")), rows, buckets


def sketch_estimates(names: DataFrame, grid: tuple[DataFrame, int, int], kind: str = "count_min", seed: int = 1) -> DataFrame:
    """(item, est) of the items in ``names``: the least counter, or the middle of the signed ones."""
    cells, rows, buckets = grid
    signed = F.when(F.pmod(F.xxhash64("item", "row", F.lit(seed + 1)), F.lit(2)) == 0, 1).otherwise(-1) if kind == "count_sketch" else F.lit(1)
    asked = names.select("item").distinct().select("item", F.explode(F.sequence(F.lit(0), F.lit(rows - 1))).alias("row")).withColumn("bucket", F.pmod(F.xxhash64("item", "row", F.lit(seed)), F.lit(buckets))).withColumn("sign", signed)
    read = asked.join(cells, ["row", "bucket"]).select("item", (F.col("v") * F.col("sign")).alias("v"))
    if kind == "count_min":
        return read.groupBy("item").agg(F.min("v").alias("est"))
    return read.groupBy("item").agg(F.sort_array(F.collect_list("v")).alias("v")).select("item", F.element_at("v", rows // 2 + 1).alias("est"))


def built_in_top(items: DataFrame, k: int = 10) -> DataFrame:
    """Spark's own sketch of the most frequent items, as a witness: (item, est)."""
    top = items.agg(F.expr(f"approx_top_k(item, {k}, 10000)").alias("top"))
    return top.select(F.inline("top")).toDF("item", "est")


def built_in_frequent(items: DataFrame, support: float) -> DataFrame:
    """Spark's ``freqItems``: a superset of the frequent items, without counts."""
    return items.select(F.col("item").cast("string").alias("item")).freqItems(["item"], support).select(F.explode("item_freqItems").alias("item"))


def space(theta: Number, eps: Number, delta: Number, n: int) -> dict[str, float]:
    """The published space bounds of the item miners, in entries."""
    t, e, d = (float(fraction(v)) for v in (theta, eps, delta))
    return {"exact": float("nan"), "elimination": math.ceil(1 / t), "bounded elimination": math.ceil(1 / (t * e)), "lossy": math.log(max(t * e * n, math.e)) / (t * e), "false negative": (2 + 2 * math.log(2 / d)) / t}


def pair_bound(limits: Limits, length: int) -> int:
    """The bound on pairs held for fixed-length transactions."""
    return (limits.per_elimination + 1) * pairs(length)


def lossless(items: DataFrame, level: Number) -> int:
    """The most occurrences that a segment miner at ``level`` may miss."""
    return max_missed(level, items.count())
