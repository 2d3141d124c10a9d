import pytest
from pyspark.sql import functions as F

from basketflow.functions.thresholds import min_count
from basketflow.streaming import driver

pytest.importorskip("google.protobuf")


def test_stateful_miner_goes_on_between_batches(spark, tmp_path):
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    rows = [(i, i, ["a", "b", "c"] if i % 2 else ["a", "d"]) for i in range(60)]
    for p in range(3):
        spark.createDataFrame(rows[p * 20 : p * 20 + 20], "tid long, seq long, items array<string>").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema("tid long, seq long, items array<string>").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    q = driver.mine_stateful(stream, "0.2", "0.5", 1, 3).writeStream.format("memory").queryName("told").outputMode("update").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    last = spark.table("told").where(F.col("n") == 60)
    found = {r["itemset"]: r["cnt"] for r in last.collect()}
    assert found["a"] == 60 and found["a|b|c"] <= 30 and {"a|b", "a|c", "b|c", "a|d"} <= set(found)
    assert min_count("0.2", 60) == 13
