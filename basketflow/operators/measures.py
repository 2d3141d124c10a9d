"""Accuracy and cost measures: exact answers beside reported ones, bounds beside what was held."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from basketflow.functions import itemsets as it
from basketflow.functions.thresholds import Limits, fraction, pairs
from basketflow.operators import exact
from basketflow.session import stored as cut

def false_negatives(truth: DataFrame, reported: DataFrame) -> DataFrame:
    """Frequent sets that were not reported."""
    return truth.join(reported.select("itemset"), "itemset", "left_anti")


def false_positives(truth: DataFrame, reported: DataFrame) -> DataFrame:
    """Reported sets that are not frequent."""
    return reported.join(truth.select("itemset"), "itemset", "left_anti")


def precision_recall(truth: DataFrame, reported: DataFrame) -> DataFrame:
    """One row: n_true, n_reported, n_both, precision, recall."""
    both = truth.select("itemset", F.lit(1).alias("t")).join(reported.select("itemset", F.lit(1).alias("r")), "itemset", "full_outer")
    sums = both.agg(F.coalesce(F.sum("t"), F.lit(0)).alias("n_true"), F.coalesce(F.sum("r"), F.lit(0)).alias("n_reported"), F.coalesce(F.sum(F.col("t") * F.col("r")), F.lit(0)).alias("n_both"))
    return sums.select("*", F.try_divide("n_both", "n_reported").alias("precision"), F.try_divide("n_both", "n_true").alias("recall"))


def count_error(truth: DataFrame, reported: DataFrame) -> DataFrame:
    """(itemset, error): how far a reported count lies under the support."""
    return truth.select("itemset", F.col("cnt").alias("support")).join(reported.select("itemset", "cnt"), "itemset").select("itemset", (F.col("support") - F.col("cnt")).alias("error"))


def audit(tx: DataFrame, reported: DataFrame, at_least: int, floor: int, within: bool, max_k: int, one_sided: str = "no_false_negatives") -> DataFrame:
    """For each level up to ``max_k``: n_true, false_negatives, below_floor, outside_interval, c_within_bound.

    ``reported``: (level, itemset, cnt, cnt_upper). ``below_floor``: reported sets with a support under ``floor``;
    ``outside_interval``: reported sets whose support is not between their bounds. For miners without false positives
    (``no_false_positives``) false negatives are not counted (null).
    """
    truth = cut(exact.levelwise(tx, "0.5", max_k, at_least=max(1, floor)))
    told = cut(reported.where(F.col("level") <= max_k))
    frequent = truth.where(F.col("cnt") >= at_least)
    levels = tx.sparkSession.range(1, max_k + 1).select(F.col("id").cast("int").alias("level"))

    def tally(df: DataFrame, name: str) -> DataFrame:
        return df.groupBy("level").agg(F.count(F.lit(1)).alias(name))

    outside = told.join(truth.select("itemset", F.col("cnt").alias("support")), "itemset").where("support < cnt OR support > cnt_upper")
    parts = [tally(frequent, "n_true"), tally(told.join(truth.select("itemset"), "itemset", "left_anti"), "below_floor"), tally(outside, "outside_interval"), tally(false_negatives(frequent, told), "false_negatives")]
    out = levels
    for p in parts:
        out = out.join(p, "level", "left")
    names = ["n_true", "below_floor", "outside_interval", "false_negatives"]
    out = out.select("level", *[F.coalesce(n, F.lit(0)).alias(n) for n in names], F.lit(within).alias("c_within_bound"))
    return out if one_sided == "no_false_negatives" else out.drop("false_negatives")


def audit_items(items: DataFrame, reported: DataFrame, at_least: int, floor: int, within: bool) -> DataFrame:
    """One row of the same measures for single items; ``reported``: (item, cnt, cnt_upper)."""
    truth = items.groupBy("item").agg(F.count(F.lit(1)).alias("support"))
    both = truth.join(reported.select("item", "cnt", "cnt_upper"), "item", "left")
    told = F.col("cnt").isNotNull()

    def n(condition) -> F.Column:
        return F.coalesce(F.sum(F.when(condition, 1).otherwise(0)), F.lit(0))

    return both.agg(
        n(F.col("support") >= at_least).alias("n_true"), n((F.col("support") >= at_least) & ~told).alias("false_negatives"),
        n(told & (F.col("support") < floor)).alias("below_floor"), n(told & ((F.col("support") < F.col("cnt")) | (F.col("support") > F.col("cnt_upper")))).alias("outside_interval"),
    ).withColumn("c_within_bound", F.lit(within))


def memory(shards: DataFrame, k: int = 2) -> DataFrame:
    """Peak pairs of each shard and an estimate of their bytes (4 for each item and 8 for a count)."""
    return shards.select("shard", "peak_pairs", (F.col("peak_pairs") * (4 * k + 8)).alias("bytes"), "longest_buffer")


def lemma_bound(shards: DataFrame, limits: Limits, txn_len: int) -> DataFrame:
    """Pairs held beside the bound (ceil(1 / (theta * eps)) + 1) * C(length, 2)."""
    bound = (limits.per_elimination + 1) * pairs(txn_len)
    return shards.select("shard", F.lit(bound).alias("bound"), (F.col("peak_pairs") <= bound).alias("within_bound"))


def eliminations(trace: DataFrame, limits: Limits) -> DataFrame:
    """Whether c <= theta * eps * n held at every elimination of each shard."""
    te = limits.theta * limits.eps_rel
    return trace.groupBy("shard").agg(F.max("c").alias("c"), F.max(F.col("c") * te.denominator - F.col("n") * te.numerator).alias("excess")).select("shard", "c", (F.col("excess") <= 0).alias("c_within_bound"))


def buffer_length(trace: DataFrame) -> DataFrame:
    return trace.agg(F.min("buffer").alias("shortest"), F.expr("percentile_approx(buffer, 0.5)").alias("median"), F.max("buffer").alias("longest"))


def summary_bytes(itemsets: DataFrame) -> DataFrame:
    """Entries of each level and their estimated bytes; a summary on disk, if written as it is."""
    return itemsets.groupBy("level").agg(F.count(F.lit(1)).alias("entries")).select("level", "entries", (F.col("entries") * (F.col("level") * 4 + 8)).alias("bytes"))


def throughput(run: Callable[[], DataFrame], n: int) -> dict[str, float]:
    """Seconds of a run (its rows counted) and transactions a second."""
    began = time.perf_counter()
    rows = run().count()
    s = time.perf_counter() - began
    return {"seconds": s, "per_second": n / s if s else float("inf"), "rows": rows}


def scans(tx: DataFrame, run: Callable[[DataFrame], DataFrame]) -> float:
    """How often a method reads the transactions, measured: rows that passed while it ran, by their number."""
    n = tx.count()
    read = tx.sparkSession.sparkContext.accumulator(0)

    def count(batches):
        for b in batches:
            read.add(b.num_rows)
            yield b

    run(tx.mapInArrow(count, tx.schema)).count()
    return read.value / n if n else 0.0


def eps_sweep(tx: DataFrame, theta, eps_list: list, max_k: int = 3) -> DataFrame:
    """For each eps: the sets reported, those frequent, and c beside its bound, for segment elimination; ``tx`` has ``seg``.

    The items that are frequent alone are the same for every eps, so the stream is cut down to them once, and equal baskets of
    a segment become one with a weight: the exact miner and each eps read that table.
    """
    from basketflow.operators import mining

    n = it.total(tx)
    limits = Limits.of(theta)
    least = limits.min_count(n)
    tx = cut(it.compacted(mining.narrowed(tx, least)[0], ["seg"]))
    truth = cut(exact.levelwise(cut(it.compacted(tx)), theta, max_k, at_least=least))
    rows = []
    for e in eps_list:
        summary, plan = mining.segments(tx, theta, e, max_k=max_k)
        told = cut(mining.answer(summary))
        c = plan.agg(F.sum("c_g")).first()[0] or 0
        both = precision_recall(truth, told).first()
        rows.append((str(e), both["n_true"], both["n_reported"], both["n_both"], c, float(limits.theta * fraction(e) * n)))
    return tx.sparkSession.createDataFrame(rows, "eps string, n_true long, n_reported long, n_both long, c long, c_bound double")


def compare_items(truth: DataFrame, answers: dict[str, DataFrame]) -> DataFrame:
    """One row for each method: reported, true, both; answers and truth have ``item``."""
    out = None
    for name, told in answers.items():
        row = precision_recall(truth.select(F.col("item").alias("itemset")), told.select(F.col("item").alias("itemset"))).select(F.lit(name).alias("method"), "n_true", "n_reported", "n_both")
        out = row if out is None else out.unionByName(row)
    return out
