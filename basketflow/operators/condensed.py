"""Condensed answers and what is made of them: closed and maximal sets, covers, rules, changes, churn."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from basketflow.functions.itemsets import without_each
from basketflow.session import stored as cut


def _larger(freq: DataFrame, by: list[str]) -> DataFrame:
    """(by, itemset, above): for each set, the counts of the frequent sets with one item more."""
    return freq.where("level > 1").select(*by, F.explode(without_each(F.col("itemset"))).alias("itemset"), F.col("cnt").alias("above"))


def closed(freq: DataFrame, by: list[str] | None = None) -> DataFrame:
    """Sets whose count is over that of every superset."""
    by = by or []
    best = _larger(freq, by).groupBy(*by, "itemset").agg(F.max("above").alias("above"))
    return freq.join(best, [*by, "itemset"], "left").where("above IS NULL OR above < cnt").select(*freq.columns)


def maximal(freq: DataFrame, by: list[str] | None = None) -> DataFrame:
    """Sets without a frequent superset."""
    by = by or []
    return freq.join(_larger(freq, by).select(*by, "itemset"), [*by, "itemset"], "left_anti")


def covers(freq: DataFrame, delta: float) -> DataFrame:
    """(q, p): q contains p (or is p) and its support is at most a part ``delta`` lower. Pairs come from the subsets of q."""
    near, pairs = freq.select(F.col("itemset").alias("q"), F.col("itemset").alias("p"), F.col("cnt").alias("q_cnt")), None
    pairs = near
    while True:  # at most as many rounds as the longest set has items
        near = cut(near.where(F.size("p") > 1).select("q", F.explode(without_each(F.col("p"))).alias("p"), "q_cnt").distinct())
        if near.limit(1).count() == 0:
            break
        pairs = pairs.unionByName(near)
    return pairs.join(freq.select(F.col("itemset").alias("p"), F.col("cnt").alias("p_cnt")), "p").where(1 - F.col("q_cnt") / F.col("p_cnt") <= delta).select("q", "p")


def delta_cover(freq: DataFrame, delta: float) -> DataFrame:
    """Representatives (itemset, covered) that together cover all frequent sets, picked greedily."""
    left = cut(covers(freq, delta))
    chosen = []
    while True:
        best = left.groupBy("q").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), F.size("q").desc(), "q").limit(1).collect()
        if not best:
            break
        chosen.append((best[0]["q"], best[0]["n"]))
        done = left.where(F.col("q") == F.array(*[F.lit(x) for x in best[0]["q"]])).select("p")
        left = cut(left.join(done, "p", "left_anti"))
    return freq.sparkSession.createDataFrame(chosen, "itemset array<string>, covered long")


def rules(freq: DataFrame, n: int, min_confidence: float) -> DataFrame:
    """(antecedent, consequent, cnt, support, confidence, lift) of the rules with one item on the right."""
    whole = freq.where("level > 1").select("itemset", "cnt", F.posexplode("itemset").alias("i", "consequent"))
    split = whole.select(F.concat(F.slice("itemset", 1, F.col("i")), F.slice("itemset", F.col("i") + 2, F.size("itemset"))).alias("antecedent"), "consequent", "cnt")
    left = freq.select(F.col("itemset").alias("antecedent"), F.col("cnt").alias("left_cnt"))
    right = freq.where("level = 1").select(F.element_at("itemset", 1).alias("consequent"), F.col("cnt").alias("right_cnt"))
    made = split.join(left, "antecedent").join(right, "consequent")
    confidence = F.col("cnt") / F.col("left_cnt")
    return made.where(confidence >= min_confidence).select("antecedent", "consequent", "cnt", (F.col("cnt") / n).alias("support"), confidence.alias("confidence"), (confidence * n / F.col("right_cnt")).alias("lift"))


def change(before: DataFrame, after: DataFrame, n_before: int, n_after: int) -> DataFrame:
    """(itemset, before, after, difference): supports in two answers; a set that one of them lacks has 0 there."""
    a = before.select("itemset", (F.col("cnt") / n_before).alias("before"))
    b = after.select("itemset", (F.col("cnt") / n_after).alias("after"))
    both = a.join(b, "itemset", "full_outer").select("itemset", F.coalesce("before", F.lit(0.0)).alias("before"), F.coalesce("after", F.lit(0.0)).alias("after"))
    return both.withColumn("difference", F.col("after") - F.col("before"))
