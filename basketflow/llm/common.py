"""Helpers shared by the operators of this package."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from basketflow.session import Tables, cut

DOC_COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")
DOC_TYPES = {"doc_id": T.LongType(), "text": T.StringType(), "lang": T.StringType(), "source": T.StringType(), "n_chars": T.LongType()}

#: White space of the word contract: space, tab, line feed, vertical tab, form feed, carriage return.
WORD = r"[^\x20\x09-\x0D]+"


#: Bytes of a batch that crosses from Spark to Python.
BATCH_BYTES = 8 << 20


def bounded_batches(df: DataFrame) -> DataFrame:
    """``df``; from now on its session sends Python at most ``BATCH_BYTES`` at once, so that rows of long texts don't add up.

    The setting can change at any time and bounds memory only; a smaller one stays.
    """
    key, conf = "spark.sql.execution.arrow.maxBytesPerBatch", df.sparkSession.conf
    now = conf.get(key, None)
    if now is None or not now.rstrip("b").isdigit() or not 0 < int(now.rstrip("b")) <= BATCH_BYTES:
        conf.set(key, str(BATCH_BYTES))
    return df


def documents(df: DataFrame) -> DataFrame:
    """The five columns of ``documents`` with their types; a missing column is null, extra columns go."""
    have = set(df.columns)
    return df.select(*[(F.col(f"`{c}`") if c in have else F.lit(None)).cast(DOC_TYPES[c]).alias(c) for c in DOC_COLUMNS])


def utf8_size(text: Column) -> Column:
    return F.coalesce(F.octet_length(text), F.lit(0)).cast("long")


def numbered(df: DataFrame, groups: list[str], order: list[str], name: str, rows_per_bucket: int = 50_000, rows: int | None = None) -> DataFrame:
    """Add ``name``: gapless numbers from 0 inside each group, without one task per group.

    Rows of a group are dealt into hash buckets of ``order``; a bucket's offset is the sum of the sizes of the buckets
    before it. ``df`` is read twice and must be the same both times. Repeated rows get different numbers.
    """
    rows = df.count() if rows is None else rows
    buckets = max(1, -(-rows // rows_per_bucket)) * 4
    dealt = df.withColumn("_b", F.pmod(F.xxhash64(*order), F.lit(buckets)))
    sizes = dealt.groupBy(*groups, "_b").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy(*groups).orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sizes.select(*groups, "_b", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_o"))
    inside = Window.partitionBy(*groups, "_b").orderBy(*order)
    return dealt.join(offsets, [*groups, "_b"]).withColumn(name, (F.col("_o") + F.row_number().over(inside) - 1).cast("long")).drop("_b", "_o")


def _pointed(rows: DataFrame, points: DataFrame, column: str, how: str = "inner") -> DataFrame:
    """``rows`` with ``column`` put where ``points`` (node, to) points it; a value that points nowhere stays if ``how`` is left."""
    to = points.select(F.col("node").alias("_at"), F.col("to").alias("_to"))
    joined = rows.join(to, rows[column] == F.col("_at"), how)
    return joined.select(*[F.coalesce("_to", rows[c]).alias(c) if c == column else rows[c] for c in rows.columns])


def components(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """(node, component): the smallest node reachable over undirected ``edges``; nodes without an edge are not listed.

    Nodes are ordered by a hash. Each round points every node at the first of itself and its neighbours, puts both ends of
    every edge in their pointers' place and drops loops and repeats, so the edges that a round reads shrink from round to
    round. The pointers are put together from the last round to the first one, each round's with fewer rows than the one
    before it. No edge or label reaches the driver, only counts. Rounds are written as tables, whose true sizes tell Spark
    which joins to broadcast (estimates over checkpointed joins multiply from round to round), and deleted at the end.
    """
    spark = edges.sparkSession
    tables = Tables(spark, "components")
    place = lambda n: F.xxhash64(n, F.lit("components"))
    ordered = [F.least("x", "y").alias("x"), F.greatest("x", "y").alias("y")]
    turned = F.inline(F.array(F.struct(F.col("x").alias("node"), F.col("y").alias("y")), F.struct(F.col("y").alias("node"), F.col("x").alias("y"))))
    live = tables.put(edges.select(F.col(a).alias("x"), F.col(b).alias("y")).where("x <> y").select(*ordered).distinct())
    rounds: list[DataFrame] = []
    while not live.isEmpty():
        if len(rounds) == max_rounds:
            raise RuntimeError(f"components did not settle in {max_rounds} rounds")
        best = F.min(F.struct(place(F.col("y")).alias("h"), F.col("y").alias("to")))
        own = F.struct(place(F.col("node")).alias("h"), F.col("node").alias("to"))
        points = tables.put(live.select(turned).groupBy("node").agg(best.alias("best")).select("node", F.least("best", own)["to"].alias("to")))
        rounds.append(points)
        moved = _pointed(_pointed(live, points, "x"), points, "y").where("x <> y")
        live = tables.put(moved.select(*ordered).distinct())
    ends = rounds.pop() if rounds else live.select(F.col("x").alias("node"), F.col("y").alias("to"))
    while rounds:
        ends = tables.put(_pointed(rounds.pop(), ends, "to", "left"))
    # The end of a component's pointers is one of its nodes; its smallest node names it.
    least = tables.put(ends.groupBy(F.col("to").alias("node")).agg(F.min("node").alias("to")))
    found = cut(_pointed(ends, least, "to").select("node", F.col("to").alias("component")))
    tables.drop()
    return found
