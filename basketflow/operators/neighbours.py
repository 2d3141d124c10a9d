"""Neighbouring problems: heavy hitters in hierarchies, distributed top-k, count time series, samples of streams."""

from __future__ import annotations

from collections import defaultdict

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from basketflow.functions.thresholds import Number, min_count
from basketflow.operators import items
from basketflow.session import stored as cut


def hierarchical_heavy_hitters(leaves: DataFrame, parents: list[DataFrame], phi: Number, boundary: str = "gt") -> DataFrame:
    """(depth, node, cnt, total): nodes whose count, without what heavy hitters below them already account for, is frequent.

    ``leaves``: (node, n). ``parents``: for each step up, (node, parent). The depth is fixed, so this is one unrolled plan.
    """
    n = leaves.agg(F.sum("n")).first()[0] or 0
    least = min_count(phi, n, boundary)
    depth = len(parents)
    level = leaves.groupBy("node").agg(F.sum("n").alias("cnt"), F.sum("n").alias("total"))
    out = None
    for step in range(depth + 1):
        own = level.where(F.col("cnt") >= least).select(F.lit(depth - step).alias("depth"), "node", "cnt", "total")
        out = own if out is None else out.unionByName(own)
        if step < depth:
            rest = F.when(F.col("cnt") >= least, 0).otherwise(F.col("cnt"))
            level = level.join(parents[step], "node").groupBy(F.col("parent").alias("node")).agg(F.sum(rest).alias("cnt"), F.sum("total").alias("total"))
    return out


def hierarchical_sketch(leaves: DataFrame, parents: list[DataFrame], phi: Number, eps: float, conf: float) -> DataFrame:
    """The randomized form: each level's counts are read from a count-min sketch of its nodes. (depth, node, est, total)."""
    n = leaves.agg(F.sum("n")).first()[0] or 0
    least, depth = min_count(phi, n), len(parents)
    level = leaves.groupBy("node").agg(F.sum("n").alias("n"))
    out = None
    for step in range(depth + 1):
        stream = level.select(F.col("node").alias("item"), "n")
        grid, rows, buckets = items.sketch(stream.select("item"), eps, conf)
        weighed = stream.select("item", "n", F.explode(F.sequence(F.lit(0), F.lit(rows - 1))).alias("row")).withColumn("bucket", F.pmod(F.xxhash64("item", "row", F.lit(1)), F.lit(buckets))).groupBy("row", "bucket").agg(F.sum("n").alias("v"))
        est = items.sketch_estimates(stream, (weighed, rows, buckets))
        own = est.where(F.col("est") >= least).join(stream.withColumnRenamed("n", "total"), "item").select(F.lit(depth - step).alias("depth"), F.col("item").alias("node"), "est", "total")
        out = own if out is None else out.unionByName(own)
        if step < depth:
            level = level.join(parents[step], "node").groupBy(F.col("parent").alias("node")).agg(F.sum("n").alias("n"))
    return out


def top_k(weights: DataFrame, k: int) -> DataFrame:
    return weights.groupBy("item").agg(F.sum("w").alias("total")).orderBy(F.desc("total"), "item").limit(k)


class TopKCoordinator:
    """Keeps a top-k over sites: each site has an adjustment for each item, summing to 0 over the sites, and while every site's
    adjusted values put the top-k items first, nothing is sent. Sites name the items that break this; a resolution gathers
    only those and the top-k, and deals out their slack anew, until no site is broken. With a ``tolerance`` an item outside
    may weigh up to that part of the k-th total more than an item inside; the sites share this slack evenly."""

    def __init__(self, k: int, tolerance: float = 0.0):
        self.k, self.tolerance, self.slack = k, tolerance, 0.0
        self.values: dict[str, dict[str, float]] = defaultdict(lambda: defaultdict(float))
        self.adjust: dict[str, dict[str, float]] = defaultdict(lambda: defaultdict(float))
        self.top: list[str] = []
        self.sent = self.resolutions = 0

    def _breaking(self) -> set[str]:
        """The items that some site sees above one of the top-k; a site sends the name of each."""
        held, out = set(self.top), set()
        for s, values in self.values.items():
            own = self.adjust[s]
            low = min(values[x] + own[x] for x in held) + self.slack
            over = {x for x in values if x not in held and values[x] + own[x] > low}
            self.sent += len(over)
            out |= over
        return out

    def epoch(self, cells: list[tuple[str, str, float]]) -> None:
        for site, item, w in cells:
            self.values[site][item] += w
        if not self.top:
            self._resolve({x for v in self.values.values() for x in v})
        gathered: set[str] = set()
        while new := self._breaking() - gathered:
            gathered |= new
            self._resolve(gathered | set(self.top))

    def _resolve(self, among: set[str]) -> None:
        """Gather the items' values, pick the top-k among them and make each one's adjusted value the same at every site."""
        self.resolutions += 1
        total = {x: sum(v[x] for v in self.values.values()) for x in among}
        self.top = sorted(total, key=lambda x: (-total[x], x))[: self.k]
        self.slack = self.tolerance * total[self.top[-1]] / len(self.values) if self.top else 0.0
        for v in self.values:
            for x in among:
                self.adjust[v][x] = total[x] / len(self.values) - self.values[v][x]
        self.sent += 2 * len(among) * len(self.values)


def monitor_top_k(cells: DataFrame, k: int, tolerance: float = 0.0) -> tuple[list[tuple[str, float]], DataFrame]:
    """Run the coordinator over (epoch, site, item, w) aggregates (sites x items of them for each epoch, streamed to the
    driver): the final top-k and (method, messages, resolutions) beside shipping every cell each epoch."""
    c, epoch, batch, shipped = TopKCoordinator(k, tolerance), None, [], 0
    for r in cells.orderBy("epoch").toLocalIterator():
        if r["epoch"] != epoch and batch:
            c.epoch(batch)
            batch = []
        epoch = r["epoch"]
        batch.append((r["site"], r["item"], float(r["w"])))
        shipped += 1
    if batch:
        c.epoch(batch)
    total = {x: sum(c.values[s][x] for s in c.values) for x in c.top}
    rows = [("monitor", c.sent, c.resolutions), ("ship_all", shipped, 0)]
    return sorted(total.items(), key=lambda v: (-v[1], v[0])), cells.sparkSession.createDataFrame(rows, "method string, messages long, resolutions long")


def temporal_statistics(series: DataFrame) -> DataFrame:
    """Regression of counts on time for (itemset, t, y): the sums, slope, intercept and r2. Sums of parts add up."""
    return series.groupBy("itemset").agg(
        F.count(F.lit(1)).alias("n"), F.sum("y").alias("sum_y"), F.sum(F.col("t") * F.col("y")).alias("sum_ty"),
        F.regr_slope("y", "t").alias("slope"), F.regr_intercept("y", "t").alias("intercept"), F.regr_r2("y", "t").alias("r2"),
    )


def temporal_prefixes(series: DataFrame) -> DataFrame:
    """(itemset, t, n, st, sy, sty, stt, syy): sums of everything up to t; an interval is the difference of two rows."""
    w = Window.partitionBy("itemset").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
    t, y = F.col("t").cast("double"), F.col("y").cast("double")
    return series.select("itemset", "t", F.count(F.lit(1)).over(w).alias("n"), F.sum(t).over(w).alias("st"), F.sum(y).over(w).alias("sy"), F.sum(t * y).over(w).alias("sty"), F.sum(t * t).over(w).alias("stt"), F.sum(y * y).over(w).alias("syy"))


def temporal_interval(prefixes: DataFrame, start: int, end: int) -> DataFrame:
    """(itemset, n, slope, intercept) over start <= t <= end from prefix sums alone."""
    at = prefixes.where(F.col("t").isin(start - 1, end))
    names = ("n", "st", "sy", "sty", "stt")
    d = at.groupBy("itemset").agg(*[F.sum(F.when(F.col("t") == end, F.col(c)).otherwise(-F.col(c))).alias(c) for c in names])
    slope = (F.col("n") * F.col("sty") - F.col("st") * F.col("sy")) / (F.col("n") * F.col("stt") - F.col("st") * F.col("st"))
    return d.select("itemset", "n", slope.alias("slope"), ((F.col("sy") - slope * F.col("st")) / F.col("n")).alias("intercept"))


def online_sample(tx: DataFrame, size: int, seed: int = 1, decay: float | None = None, place: str = "seq", now: int | None = None) -> DataFrame:
    """The ``size`` transactions with the least priority by hash: a uniform sample that merges over parts of a stream. With
    ``decay`` older arrivals are taken with exponentially less weight."""
    unit = (F.pmod(F.xxhash64("tid", F.lit(seed)), F.lit(1 << 52)) + 1) / F.lit(float(1 << 52))
    priority = -F.log(unit)
    if decay is not None:
        priority = F.log(priority) - (F.lit(now) - F.col(place)) * F.log(F.lit(float(decay)))
    return tx.withColumn("priority", priority).orderBy("priority", "tid").limit(size).drop("priority")


def drift(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: the total variation distance of two item histograms (item)."""
    def share(df: DataFrame, name: str) -> DataFrame:
        total = df.agg(F.count(F.lit(1)).alias("all"))
        return df.groupBy("item").agg(F.count(F.lit(1)).alias("n")).crossJoin(F.broadcast(total)).select("item", (F.col("n") / F.col("all")).alias(name))

    both = share(a, "p").join(share(b, "q"), "item", "full_outer")
    return both.agg((F.sum(F.abs(F.coalesce("p", F.lit(0.0)) - F.coalesce("q", F.lit(0.0)))) / 2).alias("distance"))


def concise_sample(stream: DataFrame, footprint: int, seed: int = 1) -> tuple[DataFrame, int]:
    """(item, cnt) of a sample whose pairs fit the footprint, and the rate 1 / 2**r at which rows were taken by hash."""
    rate = 0
    while True:
        taken = stream.where(F.pmod(F.xxhash64("pos", "item", F.lit(seed)), F.lit(1 << rate)) == 0)
        sample = cut(taken.groupBy("item").agg(F.count(F.lit(1)).alias("cnt")))
        used = sample.agg(F.coalesce(F.sum(F.when(F.col("cnt") > 1, 2).otherwise(1)), F.lit(0))).first()[0]
        if used <= footprint or rate >= 40:
            return sample, rate
        rate += 1
