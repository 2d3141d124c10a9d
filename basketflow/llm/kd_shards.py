"""Sharding by a k-d tree over document metadata, with DataFrame functions only.

Every node is cut along its widest metadata dimension at the weighted median of the bytes (at k/n of the bytes where n
leaves remain and k go left) until each leaf has its share. A median is found by refining a histogram of an order key three
times, for all nodes of a level at once, so a level costs four aggregations whatever the data hold; the key ends in a hash,
which cuts through ties and so through any source or length that holds much of the table.

Equal texts are one unit and stay together, unless they weigh more than ``WHOLE`` of a shard; such hot groups are salted.

Defined cases: null texts count as empty (size 1, crc32 0) and are one group; repeated rows each get a slot; fewer units than
shards leave shards empty; an empty table gives no rows; columns beyond the five of ``documents`` are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from basketflow.llm.common import documents, numbered, utf8_size
from basketflow.session import cut

#: Part of a shard's bytes up to which a group of equal texts stays whole.
WHOLE = 1 / 8
BITS = (18, 17, 17)
DIMS = ("length", "source_at", "lang_at", "doc_at")


def _unit_hash(*cols):
    return F.pmod(F.xxhash64(*cols), F.lit(1 << 30)) / F.lit(float(1 << 30))


def described(docs: DataFrame) -> DataFrame:
    """Row metadata: size, crc32, group of equal texts, and the dimensions of the tree."""
    d = documents(docs)
    text = F.coalesce("text", F.lit(""))
    return d.select(
        "doc_id",
        (utf8_size(F.col("text")) + 1).alias("size"),
        F.crc32(text.cast("binary")).alias("text_crc32"),
        F.xxhash64(text).alias("copies"),
        F.log1p(utf8_size(F.col("text")).cast("double")).alias("length"),
        _unit_hash(F.coalesce("source", F.lit(""))).alias("source_at"),
        _unit_hash(F.coalesce("lang", F.lit(""))).alias("lang_at"),
        F.coalesce(F.col("doc_id").cast("double"), F.lit(0.0)).alias("doc_at"),
    )


def _units(rows: DataFrame, shards: int) -> tuple[DataFrame, DataFrame]:
    """(rows with their unit, units with weight, dimensions scaled to 0..1, and the root's node)."""
    target = F.lit(float(rows.agg(F.sum("size")).first()[0] or 0) / shards)
    groups = rows.groupBy("copies").agg(F.sum("size").alias("w"))
    hot = groups.where(F.col("w") > target * WHOLE).select("copies", F.ceil(F.col("w") / (target * (WHOLE / 8))).alias("salts"))  # at most shards / WHOLE rows
    salted = rows.join(F.broadcast(hot), "copies", "left")
    keyed = salted.withColumn("unit", F.xxhash64("copies", F.when(F.col("salts").isNotNull(), F.pmod(F.xxhash64("doc_id"), F.col("salts"))).otherwise(F.lit(0)))).drop("salts")
    units = keyed.groupBy("unit").agg(F.sum("size").alias("w"), *[F.min(d).alias(d) for d in DIMS])
    span = units.agg(*[F.struct(F.min(d).alias("lo"), F.greatest(F.max(d) - F.min(d), F.lit(1e-12)).alias("width")).alias(f"{d}_span") for d in DIMS])
    scaled = units.crossJoin(F.broadcast(span)).select("unit", "w", *[((F.col(d) - F.col(f"{d}_span.lo")) / F.col(f"{d}_span.width")).alias(d) for d in DIMS])
    return keyed, cut(scaled.select("*", F.lit(0).cast("long").alias("first"), F.lit(shards).cast("long").alias("leaves")))


def _cut_level(units: DataFrame) -> DataFrame:
    """Cut every node of more than one leaf once. A node is named by its first shard and its number of leaves."""
    stats = units.where("leaves > 1").groupBy("first", "leaves").agg(F.sum("w").alias("all"), *[F.struct((F.max(d) - F.min(d)).alias("width"), F.min(d).alias("lo"), F.lit(i).alias("dim")).alias(d) for i, d in enumerate(DIMS)])
    nodes = stats.select("first", "leaves", F.greatest(*DIMS).alias("widest"), F.ceil(F.col("leaves") / 2).alias("left"), "all")
    nodes = cut(nodes.select("first", "leaves", F.col("widest.dim").alias("dim"), F.col("widest.lo").alias("lo"), F.col("widest.width").alias("width"), "left", (F.col("all") * F.col("left") / F.col("leaves")).alias("need")))
    values = F.element_at(F.array(*DIMS), F.col("dim") + 1)
    level = F.when(F.col("width") > 0, F.floor((values - F.col("lo")) / F.col("width") * F.lit((1 << 20) - 1))).otherwise(F.lit(0)).cast("long")
    at = F.shiftleft(level, 32).bitwiseOR(F.pmod(F.xxhash64("unit", F.lit("order")), F.lit(1 << 32)))
    placed = units.join(F.broadcast(nodes.drop("need")), ["first", "leaves"], "left").withColumn("at", at)
    found, shift = nodes.select("first", "leaves", F.lit(0).cast("long").alias("prefix"), "need"), sum(BITS)
    for bits in BITS:
        inside = placed.join(F.broadcast(found), ["first", "leaves"]).where(F.shiftright("at", shift) == F.col("prefix"))
        shift -= bits
        bins = inside.groupBy("first", "leaves", "need", F.shiftright("at", shift).alias("bin")).agg(F.sum("w").alias("w"))
        run = Window.partitionBy("first", "leaves").orderBy("bin").rowsBetween(Window.unboundedPreceding, 0)
        over = bins.withColumn("sum", F.sum("w").over(run)).where(F.col("sum") >= F.col("need"))
        found = over.groupBy("first", "leaves", "need").agg(F.min_by(F.struct("bin", "sum", "w"), "bin").alias("b")).select("first", "leaves", F.col("b.bin").alias("prefix"), (F.col("need") - F.col("b.sum") + F.col("b.w")).alias("need"), F.col("b.w").alias("w_at"))
        found = cut(found) if shift == 0 else found.drop("w_at")
    ends = found.select("first", "leaves", "prefix", (F.col("need") * 2 >= F.col("w_at")).alias("with_it"))
    goes_left = (F.col("at") < F.col("prefix")) | ((F.col("at") == F.col("prefix")) & F.col("with_it"))
    split = placed.join(F.broadcast(ends), ["first", "leaves"], "left")
    first = F.when(F.col("prefix").isNull() | goes_left, F.col("first")).otherwise(F.col("first") + F.col("left"))
    leaves = F.when(F.col("prefix").isNull(), F.col("leaves")).when(goes_left, F.col("left")).otherwise(F.col("leaves") - F.col("left"))
    return cut(split.select("unit", "w", *DIMS, first.cast("long").alias("first"), leaves.cast("long").alias("leaves")))


def shard(docs: DataFrame, shards: int | None = None, target_bytes: int | None = None) -> DataFrame:
    """All rows with ``shard`` and a gapless ``slot``; give the number of shards, or the bytes that a leaf should reach."""
    rows = cut(described(docs))
    if shards is None:
        shards = max(1, -(-(rows.agg(F.sum("size")).first()[0] or 0) // int(target_bytes)))
    keyed, units = _units(rows, shards)
    for _ in range((shards - 1).bit_length()):
        units = _cut_level(units)
    placed = keyed.join(units.select("unit", F.col("first").cast("int").alias("shard")), "unit").select("doc_id", "size", "text_crc32", "shard")
    return numbered(cut(placed), ["shard"], ["doc_id", "text_crc32", "size"], "slot")


def op2(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return shard(docs, shards=8).select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
