"""Exact miners: level-wise, pattern growth, vertical, partition and sample in two passes, and the shared recount."""

from __future__ import annotations

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from basketflow.functions import itemsets as it
from basketflow.functions.thresholds import Number, fraction, min_count, support_level
from basketflow.session import stored as cut


def with_level(found: DataFrame) -> DataFrame:
    return found.select(F.size("itemset").alias("level"), "itemset", "cnt")


def levelwise(tx: DataFrame, theta: Number, max_k: int | None = None, boundary: str = "gt", at_least: int | None = None) -> DataFrame:
    """One scan and one shuffle for each level: candidates whose subsets are all frequent are counted on baskets cut down to
    their items. Returns (level, itemset, cnt)."""
    least = at_least if at_least is not None else min_count(support_level(theta), tx.count(), boundary)
    level = cut(it.counts(tx, 1).where(F.col("cnt") >= least))
    found, small, k = level, cut(it.projected(tx, level)), 2
    while (max_k is None or k <= max_k) and level.limit(k).count() >= k:
        if k == 2:
            counted = it.counts(small, 2)
        else:
            candidates = cut(it.closure_join(level, k))
            if candidates.limit(1).count() == 0:
                break
            counted = it.count_candidates(small, candidates, k)
        level = cut(counted.where(F.col("cnt") >= least))
        found = found.unionByName(level)
        k += 1
    return with_level(found)


def growth(tx: DataFrame, theta: Number, boundary: str = "gt", max_k: int | None = None) -> DataFrame:
    """Pattern growth by Spark's FPGrowth; its inclusive support is moved to the boundary afterwards."""
    n = tx.count()
    least = min_count(support_level(theta), n, boundary)
    model = FPGrowth(itemsCol="items", minSupport=max(0.0, (least - 0.5) / max(n, 1)), minConfidence=1.0).fit(tx.select("items"))
    found = model.freqItemsets.where(F.col("freq") >= least)
    if max_k is not None:
        found = found.where(F.size("items") <= max_k)
    return found.select(F.size("items").alias("level"), F.array_sort("items").alias("itemset"), F.col("freq").alias("cnt"))


def vertical(tx: DataFrame, theta: Number, max_k: int | None = None, boundary: str = "gt", shard_size: int = 100_000) -> DataFrame:
    """Tid-lists and their intersections. A list is kept in shards of about ``shard_size`` transactions, so that no row holds
    an unbounded list; supports are sums over shards."""
    n = tx.count()
    least = min_count(support_level(theta), n, boundary)
    shards = max(1, -(-n // shard_size))
    rows = tx.select(F.pmod(F.xxhash64("tid"), F.lit(shards)).alias("shard"), "tid", F.explode("items").alias("item"))
    lists = rows.groupBy("shard", F.array("item").alias("itemset")).agg(F.collect_list("tid").alias("tids"))
    lists = cut(_frequent_lists(lists, least))
    found, k = _supports(lists), 2
    while max_k is None or k <= max_k:
        left = lists.select("shard", F.slice("itemset", 1, k - 2).alias("prefix"), "itemset", F.element_at("itemset", -1).alias("tail"), "tids")
        right = left.select("shard", "prefix", F.col("tail").alias("tail2"), F.col("tids").alias("tids2"))
        both = left.join(right, ["shard", "prefix"]).where("tail < tail2").select("shard", F.concat("itemset", F.array("tail2")).alias("itemset"), F.array_intersect("tids", "tids2").alias("tids")).where(F.size("tids") > 0)
        lists = cut(_frequent_lists(both, least))
        level = _supports(lists)
        if level.limit(1).count() == 0:
            break
        found = found.unionByName(level)
        k += 1
    return with_level(found)


def _supports(lists: DataFrame) -> DataFrame:
    return lists.groupBy("itemset").agg(F.sum(F.size("tids")).alias("cnt"))


def _frequent_lists(lists: DataFrame, least: int) -> DataFrame:
    return lists.join(_supports(lists).where(F.col("cnt") >= least).select("itemset"), "itemset", "left_semi")


def recount(tx: DataFrame, candidates: DataFrame, at_least: int, levels: int | None = None) -> DataFrame:
    """The second pass: exact counts of the candidate sets only, those under ``at_least`` dropped. One count for each level."""
    wanted = cut(candidates.select("itemset").distinct())
    deepest = levels or (wanted.agg(F.max(F.size("itemset"))).first()[0] or 0)
    parts = []
    for k in range(1, deepest + 1):
        own = wanted.where(F.size("itemset") == k)
        if k == 1:
            counted = it.counts(tx, 1).join(own, "itemset", "left_semi")
        else:
            counted = it.count_candidates(tx, own, k)
        parts.append(counted.select("itemset", "cnt"))
    if not parts:
        return with_level(wanted.withColumn("cnt", F.lit(0).cast("long")))
    found = parts[0]
    for p in parts[1:]:
        found = found.unionByName(p)
    return with_level(found.where(F.col("cnt") >= at_least))


def local_frequent(tx: DataFrame, limits: DataFrame, max_k: int | None = None) -> DataFrame:
    """(seg, itemset, cnt) of the sets with a count over their segment's limit, level by level inside each segment.

    ``tx`` has ``seg``; ``limits`` is (seg, limit), broadcast by Spark where it is small. The engine of all segment miners.
    """
    def over(counted: DataFrame) -> DataFrame:
        return cut(counted.join(limits, "seg").where("cnt > limit").select("seg", "itemset", "cnt"))

    level = over(it.counts(tx, 1, ["seg"]))
    found, small, k = level, cut(it.projected(tx, level, ["seg"])), 2
    while (max_k is None or k <= max_k) and level.limit(1).count():
        if k == 2:
            counted = it.counts(small, 2, ["seg"])
        else:
            candidates = cut(it.closure_join(level, k, ["seg"]))
            if candidates.limit(1).count() == 0:
                break
            counted = it.count_candidates(small, candidates, k, ["seg"])
        level = over(counted)
        found = found.unionByName(level)
        k += 1
    return found


def partition_two_pass(tx: DataFrame, theta: Number, parts: int | None = None, max_k: int | None = None, boundary: str = "gt", part_size: int = 100_000) -> DataFrame:
    """Local miners at theta on each part (of about ``part_size`` transactions, four at least, if their number isn't given),
    then one exact recount of the union of what they found."""
    t = support_level(theta)
    n = tx.count()
    parts = parts or max(4, -(-n // part_size))
    dealt = tx.withColumn("seg", F.pmod(F.xxhash64("tid"), F.lit(parts)).cast("int"))
    sizes = dealt.groupBy("seg").agg(F.count(F.lit(1)).alias("n"))
    # A set over theta * N is at theta * n or more in some part: the local limit is inclusive.
    limits = cut(sizes.select("seg", (F.ceil(F.col("n") * t.numerator / F.lit(float(t.denominator))) - 1).cast("long").alias("limit")))
    candidates = local_frequent(cut(dealt), limits, max_k)
    return recount(tx, candidates, min_count(t, n, boundary))


def sample_two_pass(tx: DataFrame, theta: Number, one_in: int = 4, slack: Number = "0.8", seed: int = 1, max_k: int | None = None, boundary: str = "gt") -> tuple[DataFrame, bool]:
    """A hash sample mined at a lowered theta, recounted with its negative border; a frequent border set forces a third pass.

    Returns (level, itemset, cnt) and whether the border was hit.
    """
    t = support_level(theta)
    least = min_count(t, tx.count(), boundary)
    sample = cut(tx.where(F.pmod(F.xxhash64("tid", F.lit(seed)), F.lit(one_in)) == 0))
    lowered = min_count(t * fraction(slack), max(sample.count(), 1), "ge")
    mined = cut(levelwise(sample, theta, max_k, at_least=max(1, lowered)))
    border = cut(negative_border(tx, mined, max_k))
    counted = cut(recount(tx, mined.select("itemset").union(border), least))
    hit = counted.join(border, "itemset", "left_semi").limit(1).count() > 0
    return (levelwise(tx, theta, max_k, boundary) if hit else counted), hit


def negative_border(tx: DataFrame, mined: DataFrame, max_k: int | None = None) -> DataFrame:
    """The minimal sets outside ``mined``: items of the data that it lacks, and candidates by closure that it lacks."""
    deepest = mined.agg(F.max("level")).first()[0] or 0
    border = it.counts(tx, 1).select("itemset").join(mined.select("itemset"), "itemset", "left_anti")
    for k in range(2, deepest + 2):
        if max_k is not None and k > max_k:
            break
        previous = mined.where(F.col("level") == k - 1).select("itemset")
        border = border.union(it.closure_join(previous, k).join(mined.select("itemset"), "itemset", "left_anti"))
    return border
