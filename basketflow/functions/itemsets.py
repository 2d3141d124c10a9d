"""Column expressions on itemsets: sorted arrays without repeats."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def canonical(itemset: Column) -> Column:
    """One string for a set: its items as text, in order, parted by ``|``."""
    return F.array_join(F.array_sort(F.transform(itemset, lambda x: x.cast("string"))), "|")


def subsets(items: Column, k: int) -> Column:
    """All k-subsets of a sorted array, each sorted: an array of arrays of C(n, k) entries."""
    if k == 1:
        return F.transform(items, lambda x: F.array(x))
    if k > 2:
        # One fold over the items, so that the expression doesn't grow with k: each item is added to every smaller set so far.
        def add(sets: Column, x: Column) -> Column:
            return F.concat(sets, F.transform(F.filter(sets, lambda s: F.size(s) < k), lambda s: F.concat(s, F.array(x))))

        none = F.slice(F.transform(items, lambda x: F.array(x)), 1, 0)
        every = F.aggregate(items, F.concat(none, F.array(F.slice(items, 1, 0))), add)
        return F.when(F.size(items) >= k, F.filter(every, lambda s: F.size(s) == k)).otherwise(none)

    def with_head(x: Column, i: Column) -> Column:
        rest = F.slice(items, i + 2, F.greatest(F.size(items) - i - 1, F.lit(0)))
        return F.transform(rest, lambda y: F.array(x, y))

    return F.when(F.size(items) >= k, F.flatten(F.transform(items, with_head))).otherwise(F.slice(F.transform(items, lambda x: F.array(x)), 1, 0))


def without_each(itemset: Column) -> Column:
    """The subsets that lack one item."""
    return F.transform(itemset, lambda _, i: F.concat(F.slice(itemset, 1, i), F.slice(itemset, i + 2, F.greatest(F.size(itemset) - i - 1, F.lit(0)))))


def pair_count(items: Column) -> Column:
    n = F.size(items).cast("long")
    return F.floor(n * (n - 1) / 2)


def closure_join(previous: DataFrame, k: int, by: list[str] | None = None) -> DataFrame:
    """Candidates of size k all of whose (k-1)-subsets are in ``previous`` (by, itemset): join on the first k-2 items, then
    count the subsets that are there."""
    by = by or []
    s = previous.select(*by, "itemset", F.slice("itemset", 1, k - 2).alias("prefix"), F.element_at("itemset", -1).alias("tail"))
    other = s.select(*by, "prefix", F.col("tail").alias("tail2"))
    made = s.join(other, [*by, "prefix"]).where("tail < tail2").select(*by, F.concat("itemset", F.array("tail2")).alias("candidate"))
    if k == 2:
        return made.select(*by, F.col("candidate").alias("itemset"))
    parts = made.select(*by, "candidate", F.explode(without_each(F.col("candidate"))).alias("itemset"))
    there = parts.join(previous.select(*by, "itemset"), [*by, "itemset"], "left_semi")
    return there.groupBy(*by, "candidate").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") == k).select(*by, F.col("candidate").alias("itemset"))


#: A column that says for how many equal transactions a row stands; one each where there is no such column.
WEIGHT = "weight"


def weights(tx: DataFrame) -> list[str]:
    """The column of weights, if ``tx`` has one."""
    return [WEIGHT] if WEIGHT in tx.columns else []


def number(rows: DataFrame) -> Column:
    """How many transactions ``rows`` stand for: an aggregate."""
    return F.sum(WEIGHT) if weights(rows) else F.count(F.lit(1))


def total(tx: DataFrame) -> int:
    return tx.agg(F.coalesce(number(tx), F.lit(0))).first()[0]


def compacted(tx: DataFrame, by: list[str] | None = None) -> DataFrame:
    """One row with a weight for all equal transactions (of a group), named by the smallest tid of them."""
    return tx.groupBy(*(by or []), "items").agg(F.min("tid").alias("tid"), number(tx).alias(WEIGHT)).select("tid", *(by or []), "items", WEIGHT)


def exploded(tx: DataFrame, k: int, by: list[str] | None = None) -> DataFrame:
    """(by, itemset) for every k-subset of every transaction, with its weight."""
    return tx.select(*(by or []), *weights(tx), F.explode(subsets(F.col("items"), k)).alias("itemset"))


def packed_pairs(tx: DataFrame, by: list[str] | None = None) -> DataFrame:
    """Counts of pairs of INT items; a pair is one BIGINT while it is counted, which keeps the aggregation fixed-width."""
    by = by or []
    packed = F.flatten(F.transform("items", lambda x, i: F.transform(F.slice("items", i + 2, F.greatest(F.size("items") - i - 1, F.lit(0))), lambda y: F.shiftleft(x.cast("long"), 32).bitwiseOR(y.cast("long")))))
    counted = tx.select(*by, *weights(tx), F.explode(packed).alias("pair")).groupBy(*by, "pair").agg(number(tx).alias("cnt"))
    return counted.select(*by, F.array(F.shiftright("pair", 32).cast("int"), F.col("pair").bitwiseAND(F.lit(0xFFFFFFFF)).cast("int")).alias("itemset"), "cnt")


def counts(tx: DataFrame, k: int, by: list[str] | None = None) -> DataFrame:
    """(by, itemset, cnt) of all k-subsets. Pairs of INT items are packed."""
    by = by or []
    kind = tx.schema["items"].dataType.elementType.simpleString()
    if k == 2 and kind == "int":
        return packed_pairs(tx, by)
    if k == 1:
        return tx.select(*by, *weights(tx), F.explode("items").alias("item")).groupBy(*by, "item").agg(number(tx).alias("cnt")).select(*by, F.array("item").alias("itemset"), "cnt")
    return exploded(tx, k, by).groupBy(*by, "itemset").agg(number(tx).alias("cnt"))


#: Sets up to which a table of sets is sent whole to every task; sets are short, so some megabytes at most.
FEW_SETS = 50_000


def small_side(sets: DataFrame) -> DataFrame:
    """``sets`` (a written table) with a broadcast hint if there are few of them; else Spark shuffles."""
    return F.broadcast(sets) if sets.limit(FEW_SETS + 1).count() <= FEW_SETS else sets


def projected(tx: DataFrame, itemsets: DataFrame, by: list[str] | None = None, least: int = 2) -> DataFrame:
    """Transactions with only the items that occur in ``itemsets`` (of their group); those under ``least`` items go.

    Few sets are gathered in an array for each group, and baskets are cut where they lie; many are met by a shuffle.
    """
    by = by or []
    if itemsets.limit(FEW_SETS + 1).count() <= FEW_SETS:
        useful = itemsets.select(*by, F.explode("itemset").alias("item")).groupBy(*by).agg(F.collect_set("item").alias("_useful"))
        met = tx.join(F.broadcast(useful), by) if by else tx.crossJoin(F.broadcast(useful))
        return met.select("tid", *by, *weights(tx), F.array_intersect("items", "_useful").alias("items")).where(F.size("items") >= least)
    useful = itemsets.select(*by, F.explode("itemset").alias("item")).distinct()
    rows = tx.select("tid", *by, *weights(tx), F.explode("items").alias("item")).join(useful, [*by, "item"], "left_semi")
    return rows.groupBy("tid", *by, *weights(tx)).agg(F.array_sort(F.collect_list("item")).alias("items")).where(F.size("items") >= least)


#: Candidates that a basket is held against one by one rather than by its own subsets, which are many in long baskets.
FEW_CANDIDATES = 2_000


def count_candidates(tx: DataFrame, candidates: DataFrame, k: int, by: list[str] | None = None) -> DataFrame:
    """(by, itemset, cnt) of the k-sets in ``candidates`` (a written table), counted on transactions cut down to their items."""
    by = by or []
    small = projected(tx, candidates, by, k)
    if k > 3 and candidates.limit(FEW_CANDIDATES + 1).count() <= FEW_CANDIDATES:
        few = F.broadcast(candidates.groupBy(*by).agg(F.collect_list("itemset").alias("_candidates")))
        met = small.join(few, by) if by else small.crossJoin(few)
        inside = F.filter("_candidates", lambda c: F.forall(c, lambda x: F.array_contains("items", x)))
        return met.select(*by, *weights(tx), F.explode(inside).alias("itemset")).groupBy(*by, "itemset").agg(number(tx).alias("cnt"))
    wanted = small_side(candidates.select(*by, "itemset"))
    return exploded(small, k, by).join(wanted, [*by, "itemset"], "left_semi").groupBy(*by, "itemset").agg(number(tx).alias("cnt"))
