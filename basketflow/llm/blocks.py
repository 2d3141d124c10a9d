"""Comparing all members of a component with each other, in blocks of bounded size, without a row for each pair."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def dealt(members: DataFrame, component: str, node: str, block: int, weight: str | None = None) -> DataFrame:
    """``members`` with task, i, j and own block: each pair of one component's members meets in one task.

    A component over ``block`` in size (rows, or the sum of ``weight``) is cut into hash blocks; block pair (i, j) is a task
    of its own, so a member goes to as many tasks as its component has blocks. Small components share tasks.
    """
    measure = F.count(F.lit(1)) if weight is None else F.sum(weight)
    sizes = members.groupBy(component).agg(measure.alias("_size"))
    total = sizes.agg(F.sum("_size")).first()[0] or 0
    tasks = max(1, -(-total // block))
    many = members.join(sizes, component).withColumn("_n", F.ceil(F.col("_size") / block).cast("int"))
    own = F.pmod(F.xxhash64(F.lit("block"), node), F.col("_n")).cast("int")
    pairs = many.withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("_n") - 1)))
    small = F.xxhash64(F.lit("small"), F.pmod(F.xxhash64(component), F.lit(tasks)))
    keyed = pairs.withColumn("i", F.least("own", "other")).withColumn("j", F.greatest("own", "other"))
    return keyed.withColumn("task", F.when(F.col("_n") == 1, small).otherwise(F.xxhash64(component, "i", "j"))).drop("_size", "_n", "other")


def roots(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The smallest number reachable from each of 0..n-1 over the edges a-b."""
    label = np.arange(n)
    while True:
        low = np.minimum(label[a], label[b])
        new = label.copy()
        np.minimum.at(new, a, low)
        np.minimum.at(new, b, low)
        new = new[new]
        if (new == label).all():
            return label
        label = new


def groups(*keys: np.ndarray):
    """Index arrays of the rows with equal keys."""
    if not len(keys[0]):
        return
    order = np.lexsort(keys)
    new = np.zeros(len(order), dtype=bool)
    for k in keys:
        new[1:] |= np.diff(k[order]) != 0
    yield from np.split(order, np.flatnonzero(new))
