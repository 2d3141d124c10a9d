"""Window models over transactions: landmark, sliding, damped, tilted-time."""

from __future__ import annotations

from collections.abc import Callable
from itertools import combinations

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from basketflow.functions import itemsets as it
from basketflow.functions.thresholds import Limits, Number, fraction
from basketflow.operators import exact, mining
from basketflow.session import stored as cut


def landmark(tx: DataFrame, start, miner: Callable[[DataFrame], DataFrame], key: str = "seq") -> DataFrame:
    """Any miner over W[start, now]."""
    return miner(tx.where(F.col(key) >= F.lit(start)))


def _least(n: Column, theta: Number, boundary: str) -> Column:
    t = fraction(theta)
    level = n * t.numerator / F.lit(float(t.denominator))
    return F.floor(level) + 1 if boundary == "gt" else F.ceil(level)


def subset_rows(tx: DataFrame, by: list[str], max_k: int) -> DataFrame:
    """(by, itemset) of all subsets up to ``max_k`` items."""
    every = F.flatten(F.array(*[it.subsets(F.col("items"), k) for k in range(1, max_k + 1)]))
    return tx.select(*by, F.explode(every).alias("itemset"))


def sliding(tx: DataFrame, width: int, slide: int, theta: Number, max_k: int, place: str = "place", boundary: str = "gt") -> DataFrame:
    """(win_end, level, itemset, cnt) of the frequent sets of W[now - width + 1, now] for every now = slide, 2 * slide, ...

    ``place`` numbers arrivals from 1. Panes of ``slide`` arrivals are counted once; a pane's counts go to the windows that
    hold it, so transactions are never copied to each window. ``width`` is a multiple of ``slide``.
    """
    if width % slide:
        raise ValueError("the width must be a multiple of the slide")
    panes = tx.withColumn("pane", F.floor((F.col(place) - 1) / slide).cast("long"))
    last = panes.agg(F.max("pane").alias("last"))
    counts = subset_rows(panes, ["pane"], max_k).groupBy("pane", "itemset").agg(F.count(F.lit(1)).alias("cnt"))
    sizes = panes.groupBy("pane").agg(F.count(F.lit(1)).alias("n"))

    def ends(df: DataFrame) -> DataFrame:
        spread = df.crossJoin(F.broadcast(last)).select("*", F.explode(F.sequence(F.col("pane"), F.least(F.col("pane") + (width // slide - 1), F.col("last")))).alias("end"))
        return spread.drop("last")

    n = ends(sizes).groupBy("end").agg(F.sum("n").alias("n"))
    found = ends(counts).groupBy("end", "itemset").agg(F.sum("cnt").alias("cnt")).join(n, "end").where(F.col("cnt") >= _least(F.col("n"), theta, boundary))
    return found.select(((F.col("end") + 1) * slide).alias("win_end"), F.size("itemset").alias("level"), "itemset", "cnt")


def recomputed(tx: DataFrame, width: int, slide: int, theta: Number, max_k: int | None = None, place: str = "place", boundary: str = "gt") -> DataFrame:
    """The exact reference: every window is mined again, level by level, from a copy of its transactions; windows side by side."""
    end = F.floor((F.col(place) - 1) / slide).cast("long")
    last = tx.agg(F.floor((F.max(place) - 1) / slide).cast("long").alias("last"))
    copies = tx.crossJoin(F.broadcast(last)).select("tid", "items", F.explode(F.sequence(end, F.least(end + (width // slide - 1), F.col("last")))).alias("seg"))
    copies = cut(copies)
    limits = cut(copies.groupBy("seg").agg(F.count(F.lit(1)).alias("n")).select("seg", (_least(F.col("n"), theta, boundary) - 1).cast("long").alias("limit")))
    found = exact.local_frequent(copies, limits, max_k)
    return found.select(((F.col("seg") + 1) * slide).alias("win_end"), F.size("itemset").alias("level"), "itemset", "cnt")


def sliding_time(tx: DataFrame, width: str, slide: str, theta: Number, max_k: int, ts: str = "ts", watermark: str | None = None, boundary: str = "gt") -> DataFrame:
    """(win_start, level, itemset, cnt) over event-time windows; the counts, unfiltered, also on a stream (see ``streaming``)."""
    counted = time_counts(tx, width, slide, max_k, ts, watermark)
    sizes = tx.groupBy(F.window(ts, width, slide).alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("win_start"), "n")
    return counted.join(sizes, "win_start").where(F.col("cnt") >= _least(F.col("n"), theta, boundary)).select("win_start", F.size("itemset").alias("level"), "itemset", "cnt")


def time_counts(tx: DataFrame, width: str, slide: str, max_k: int, ts: str = "ts", watermark: str | None = None) -> DataFrame:
    rows = tx.withWatermark(ts, watermark) if watermark else tx
    return subset_rows(rows, [ts], max_k).groupBy(F.window(ts, width, slide).alias("w"), "itemset").agg(F.count(F.lit(1)).alias("cnt")).select(F.col("w.start").alias("win_start"), "itemset", "cnt")


def sliding_elimination(tx: DataFrame, width: int, slide: int, theta: Number, eps_rel: Number, max_k: int, place: str = "place", boundary: str = "gt") -> tuple[DataFrame, DataFrame]:
    """Windows larger than memory: panes are segments of the elimination miner, a window adds up its panes' summaries.

    Returns ((win_end, level, itemset, cnt, cnt_upper), (win_end, n, c)); c is at most theta * eps * n in every window.
    """
    limits = Limits.of(theta, eps_rel, boundary)
    panes = cut(tx.withColumn("seg", F.floor((F.col(place) - 1) / slide).cast("long")))
    sizes = panes.groupBy("seg").agg(F.count(F.lit(1)).alias("n"), F.sum(it.pair_count(F.col("items"))).alias("x"))
    pairs = cut(it.counts(panes, 2, ["seg"]))
    plan = cut(sizes.join(mining.cutoffs(pairs, sizes, limits, "minimal"), "seg"))

    def over(counted: DataFrame) -> DataFrame:
        return cut(counted.join(plan.select("seg", "c_g"), "seg").where("cnt > c_g").select("seg", "itemset", (F.col("cnt") - F.col("c_g")).alias("cnt")))

    level = over(pairs)
    found = it.counts(panes, 1, ["seg"]).unionByName(level)
    small = cut(it.projected(panes, level, ["seg"], 3)) if max_k > 2 else None
    for k in range(3, max_k + 1):
        level = over(it.count_candidates(small, cut(it.closure_join(level, k, ["seg"])), k, ["seg"]))
        found = found.unionByName(level)
    last = plan.agg(F.max("seg").alias("last"))

    def ends(df: DataFrame) -> DataFrame:
        return df.crossJoin(F.broadcast(last)).select("*", F.explode(F.sequence(F.col("seg"), F.least(F.col("seg") + (width // slide - 1), F.col("last")))).alias("end"))

    meta = ends(plan).groupBy("end").agg(F.sum("n").alias("n"), F.sum("c_g").alias("c"))
    sums = ends(found).groupBy("end", "itemset").agg(F.sum("cnt").alias("cnt")).join(meta, "end")
    single = F.size("itemset") == 1
    least = _least(F.col("n"), theta, boundary) - F.when(single, 0).otherwise(F.col("c"))
    kept = sums.where(F.col("cnt") >= F.greatest(least, F.lit(1)))
    end = ((F.col("end") + 1) * slide).alias("win_end")
    return kept.select(end, F.size("itemset").alias("level"), "itemset", "cnt", (F.col("cnt") + F.when(single, 0).otherwise(F.col("c"))).alias("cnt_upper")), meta.select(end, "n", "c")


def damped_exact(tx: DataFrame, decay: float, theta: Number, max_k: int, now: int, place: str = "place") -> DataFrame:
    """(level, itemset, weight): an arrival weighs decay ** (arrivals since); frequent against the total weight."""
    weighed = tx.where(F.col(place) <= now).withColumn("w", F.pow(F.lit(float(decay)), F.lit(now) - F.col(place)))
    total = weighed.agg(F.sum("w").alias("total"))
    sums = subset_rows(weighed, ["w"], max_k).groupBy("itemset").agg(F.sum("w").alias("weight"))
    return sums.crossJoin(F.broadcast(total)).where(F.col("weight") > F.col("total") * float(fraction(theta))).select(F.size("itemset").alias("level"), "itemset", "weight")


class DampedLattice:
    """Counts with the place at which they were last touched; only subsets of an arrival are updated. A new set enters with
    an estimate from its subsets: it can't have weighed more than the least of them before."""

    def __init__(self, decay: float, significant: float, max_k: int):
        self.decay, self.significant, self.max_k, self.now, self.total = decay, significant, max_k, 0, 0.0
        self.cells: dict[tuple, tuple[float, int]] = {}

    def weight(self, s: tuple) -> float:
        cell = self.cells.get(s)
        return 0.0 if cell is None else cell[0] * self.decay ** (self.now - cell[1])

    def move_to(self, place: int) -> None:
        self.total *= self.decay ** (place - self.now)
        self.now = place

    def add(self, items: tuple, place: int | None = None) -> None:
        self.move_to(self.now + 1 if place is None else place)
        self.total += 1
        before = dict.fromkeys((), 0.0)
        for k in range(1, min(self.max_k, len(items)) + 1):
            for s in combinations(items, k):
                if s in self.cells:
                    old = self.weight(s)
                elif k == 1:
                    old = 0.0
                else:
                    below = [s[:i] + s[i + 1 :] for i in range(k)]
                    if any(b not in before or before[b] < self.significant * self.total for b in below):
                        continue
                    old = min(before[b] for b in below)
                before[s] = old
                self.cells[s] = (old + 1, self.now)

    def prune(self) -> None:
        self.cells = {s: c for s, c in self.cells.items() if len(s) == 1 or self.weight(s) >= self.significant * self.total}


def damped_lattice(tx: DataFrame, decay: float, theta: Number, significant: float, max_k: int, every: int = 200, shards: int = 1, place: str = "place") -> DataFrame:
    """(level, itemset, weight) by the lattice estimator in each shard (stable hash of tid), in the order of ``place``; weights
    of shards add up. A shard that doesn't hold a set counts with the most that it may weigh there: less than ``significant``
    of the shard's weight before its last arrival, and that arrival. Never under the exact weight."""
    t = float(fraction(theta))
    end = tx.agg(F.max(place)).first()[0] or 0

    def run(batches):
        m, shard, seen = None, None, 0

        def close():
            m.move_to(end)
            most = m.significant * m.total + 1
            rows = [(list(s), m.weight(s), 0.0) for s in m.cells] + [(None, m.total, most)]
            yield pa.RecordBatch.from_arrays([pa.array([shard] * len(rows), pa.int32()), pa.array([r[0] for r in rows], pa.list_(pa.string())), pa.array([r[1] for r in rows], pa.float64()), pa.array([r[2] for r in rows], pa.float64())], ["shard", "itemset", "weight", "most"])

        for b in batches:
            for own, at, items in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if own != shard:
                    if m is not None:
                        yield from close()
                    m, shard, seen = DampedLattice(decay, significant, max_k), own, 0
                m.add(tuple(items), at)
                seen += 1
                if seen % every == 0:
                    m.prune()
        if m is not None:
            yield from close()

    dealt = tx.select(F.pmod(F.xxhash64("tid"), F.lit(shards)).cast("int").alias("shard"), F.col(place).cast("long").alias("at"), F.col("items").cast("array<string>").alias("items"))
    ordered = dealt.repartition(shards, "shard").sortWithinPartitions("shard", "at")
    out = cut(ordered.mapInArrow(run, "shard int, itemset array<string>, weight double, most double"))
    own = out.where("itemset IS NULL")
    total, most = own.agg(F.coalesce(F.sum("weight"), F.lit(0.0)), F.coalesce(F.sum("most"), F.lit(0.0))).first()
    held = out.where("itemset IS NOT NULL").drop("most").join(own.select("shard", "most"), "shard")
    # A single item that a shard doesn't hold has never come there.
    extra = F.when(F.size("itemset") == 1, F.lit(0.0)).otherwise(F.lit(most) - F.sum("most"))
    sums = held.groupBy("itemset").agg(F.sum("weight").alias("own"), extra.alias("extra"))
    return sums.select(F.size("itemset").alias("level"), "itemset", (F.col("own") + F.greatest("extra", F.lit(0.0))).alias("weight")).where(F.col("weight") > t * total)


#: Granularity of cells by age, newest first: (seconds of a cell, cells of that size).
TILTED = ((86_400, 7), (7 * 86_400, 2), (14 * 86_400, 1_000))


def tilted_cells(tx: DataFrame, max_k: int, now: Column, scheme=TILTED, ts: str = "ts", weight: Column | None = None) -> DataFrame:
    """(grain, cell_start, itemset, cnt): counts in cells that grow with their age. Each transaction is in exactly one cell.
    With ``weight`` the transactions inside a cell are weighed, and ``weight`` is the sum beside their number.

    Cells are aligned to the epoch: a transaction of age a lies in the finest grain whose span still holds its cell.
    """
    second = F.unix_timestamp(F.col(ts).cast("timestamp"))
    at = F.unix_timestamp(now)
    grain, upto = F.lit(None).cast("long"), at
    edges = []
    for seconds, cells in scheme:
        low = F.floor((upto - F.lit(seconds * cells)) / scheme[-1][0]) * scheme[-1][0]
        edges.append((seconds, low))
        upto = low
    grain = F.lit(scheme[-1][0]).cast("long")
    for seconds, low in reversed(edges):
        grain = F.when(second >= low, F.lit(seconds).cast("long")).otherwise(grain)
    placed = tx.withColumn("grain", grain).withColumn("cell_start", (F.floor(second / F.col("grain")) * F.col("grain")).cast("long"))
    if weight is None:
        return subset_rows(placed, ["grain", "cell_start"], max_k).groupBy("grain", "cell_start", "itemset").agg(F.count(F.lit(1)).alias("cnt"))
    weighed = subset_rows(placed.withColumn("_w", weight), ["grain", "cell_start", "_w"], max_k)
    return weighed.groupBy("grain", "cell_start", "itemset").agg(F.count(F.lit(1)).alias("cnt"), F.sum("_w").alias("weight"))


def tilted_query(cells: DataFrame, start: int, end: int) -> DataFrame:
    """(itemset, cnt, cnt_upper) over [start, end) seconds from the cells that cover it: cells inside count for sure, a cell
    over an end of the interval may hold any part of its count. Both are equal where the ends are cell borders."""
    first, after = F.col("cell_start"), F.col("cell_start") + F.col("grain")
    inside = (first >= start) & (after <= end)
    cover = cells.where((first < end) & (after > start))
    return cover.groupBy("itemset").agg(F.sum(F.when(inside, F.col("cnt")).otherwise(0)).alias("cnt"), F.sum("cnt").alias("cnt_upper"))
