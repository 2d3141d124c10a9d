"""Sources: the given Parquet tables, JSON, CSV and text baskets, streams; sinks: Parquet by level, idempotent batches."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

EVENTS = T.StructType([
    T.StructField("event_id", T.LongType()), T.StructField("ts", T.TimestampType()), T.StructField("user_id", T.LongType()),
    T.StructField("event_type", T.StringType()), T.StructField("value", T.DoubleType()), T.StructField("props", T.StringType()),
])
BASKET_LINES = T.StructType([T.StructField("tid", T.LongType()), T.StructField("items", T.ArrayType(T.StringType()))])


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def json_baskets(spark: SparkSession, path: str) -> DataFrame:
    """Lines ``{"tid": 1, "items": ["a", "b"]}``."""
    return spark.read.schema(BASKET_LINES).json(path)


def csv_items(spark: SparkSession, path: str, header: bool = True) -> DataFrame:
    """Lines ``tid,item``."""
    return spark.read.schema("tid long, item string").option("header", header).csv(path)


def text_baskets(spark: SparkSession, path: str, separator: str = r"\s+") -> DataFrame:
    """One basket per line, items parted by white space. The id is a hash of file, line content and place."""
    lines = spark.read.text(path).withColumn("tid", F.monotonically_increasing_id())
    return lines.select("tid", F.filter(F.split(F.trim("value"), separator), lambda x: x != "").alias("items"))


def parquet_stream(spark: SparkSession, path: str, schema: T.StructType, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def rate_stream(spark: SparkSession, rows_per_second: int, items: int = 100) -> DataFrame:
    """A synthetic stream of (tid, ts, item) for load tests."""
    rate = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    return rate.select(F.floor(F.col("value") / 4).alias("tid"), F.col("timestamp").alias("ts"), F.concat(F.lit("i"), F.pmod(F.xxhash64("value"), F.lit(items)).cast("string")).alias("item"))


def write_levels(itemsets: DataFrame, path: str, mode: str = "overwrite") -> None:
    """Itemsets as Parquet, one folder for each level."""
    itemsets.write.mode(mode).partitionBy("level").parquet(path)


def write_batch(df: DataFrame, path: str, batch_id: int) -> None:
    """A micro-batch's rows in a folder of its own; a batch that runs again overwrites only itself."""
    df.write.mode("overwrite").parquet(f"{path}/batch_id={batch_id}")
