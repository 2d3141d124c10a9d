import numpy as np
import pytest
from pyspark.sql import functions as F

from basketflow.functions import sql
from basketflow.functions.thresholds import Limits
from basketflow.operators import mining, neighbours, patterns, windows
from basketflow.plans import planner
from basketflow.sources import readers
from basketflow.streaming import driver

SF = "/root/testdata/sf0.001"


def test_table_functions_and_aggregates(spark):
    tx = spark.createDataFrame([(1, ["b", "a", "c"]), (2, ["a"])], "tid long, items array<string>")
    sql.register(spark, {"t": tx})
    assert sorted(spark.sql("SELECT itemset_key(itemset) AS k FROM baskets_t, LATERAL k_subsets(items, 2)").toPandas()["k"]) == ["a|b", "a|c", "b|c"]
    assert spark.sql("SELECT * FROM segments(10, 4)").collect()[-1]["last"] == 9
    assert [r["label"] for r in spark.sql("SELECT label FROM html_nodes('<div><p>x<br></p><b></b></div>')").collect()] == ["div", "p", "br", "b"]
    assert spark.sql("SELECT elim_items(item, 10) AS m FROM items_t").first()["m"] == {"a": 2, "b": 1, "c": 1}
    assert spark.sql("SELECT decayed_sum(1.0D, CAST(tid AS DOUBLE), 0.5D) AS s FROM baskets_t").first()["s"] == 0.75


def _write_stream(spark, folder, parts=3):
    rng = np.random.default_rng(3)
    rows = [(i, i, sorted(set(rng.choice(list("abcdef"), 3).tolist()))) for i in range(300)]
    for p in range(parts):
        spark.createDataFrame(rows[p::parts], "tid long, seq long, items array<string>").coalesce(1).write.mode("append").parquet(folder)
    return rows


def test_micro_batches_equal_batch_and_restart(spark, tmp_path):
    rows = _write_stream(spark, str(tmp_path / "in"))
    schema = spark.read.parquet(str(tmp_path / "in")).schema

    def run():
        stream = readers.parquet_stream(spark, str(tmp_path / "in"), schema)
        q = driver.mine_batches(stream, str(tmp_path / "out"), str(tmp_path / "ckpt"), "0.2", "0.5", max_k=3)
        q.awaitTermination()

    run()
    first = driver.merged(spark, str(tmp_path / "out"), "0.2", "0.5")
    assert first.meta.first()["n"] == 300
    found = {tuple(r["itemset"]) for r in mining.answer(first).collect()}
    true = {s: sum(set(s) <= set(t) for _, _, t in rows) for s in found}
    assert all(v > 0.5 * 0.2 * 300 for v in true.values())
    run()  # nothing new after a restart
    assert driver.merged(spark, str(tmp_path / "out"), "0.2", "0.5").meta.first()["n"] == 300


def test_event_time_baskets_drop_late_rows(spark, tmp_path):
    events = spark.createDataFrame([(1, "2024-01-01 00:00:01", "a"), (1, "2024-01-01 00:00:02", "b"), (2, "2024-01-01 01:00:00", "a")], "user long, ts string, item string").withColumn("ts", F.to_timestamp("ts"))
    events.coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(events.schema).parquet(str(tmp_path / "in"))
    q = driver.tumbling_baskets(stream, "user", "item", "10 minutes", "5 minutes").writeStream.format("memory").queryName("tumbled").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    assert [r["items"] for r in spark.table("tumbled").collect()] == [["a", "b"]]


def test_as_of_join(spark):
    versions = spark.createDataFrame([(10, 1), (20, 2)], "at long, version long")
    queries = spark.createDataFrame([(1, 5), (2, 10), (3, 25)], "qid long, at long")
    assert {r["qid"]: r["version"] for r in driver.latest_summary(versions, queries).collect()} == {1: None, 2: 1, 3: 2}


def test_sliding_elimination_and_damped(spark):
    rng = np.random.default_rng(3)
    rows = [(i, i, i + 1, sorted(set(rng.choice(list("abcdefgh"), 4).tolist()))) for i in range(400)]
    tx = spark.createDataFrame(rows, "tid long, seq long, place long, items array<string>")
    exact_sets = {(r["win_end"], tuple(r["itemset"])) for r in windows.sliding(tx, 200, 50, "0.3", 3).collect()}
    found, meta = windows.sliding_elimination(tx, 200, 50, "0.3", "0.5", 3)
    assert exact_sets <= {(r["win_end"], tuple(r["itemset"])) for r in found.collect()}
    assert all(r["c"] <= Limits.of("0.3", "0.5").most_eliminations(r["n"]) for r in meta.collect())
    est = {tuple(r["itemset"]): r["weight"] for r in windows.damped_lattice(tx, 0.99, "0.2", 0.01, 3).collect()}
    true = {tuple(r["itemset"]): r["weight"] for r in windows.damped_exact(tx, 0.99, "0.2", 3, 400).collect()}
    assert set(true) <= set(est) and all(est[s] >= true[s] - 1e-6 for s in true)
    with pytest.raises(ValueError):
        windows.sliding(tx, 100, 30, "0.1", 2)


def test_trees_by_hand(spark):
    pages = spark.createDataFrame([(1, "<ul><li><b>x</b></li><li>y</li></ul>"), (2, "<ul><li>x</li><li><b>y</b></li></ul>"), (3, None)], "id long, html string")
    found = {r["pattern"]: r["cnt"] for r in patterns.trees(patterns.html_nodes(pages, "id", "html"), "0.9", 4).collect()}
    assert found == {"ul:0": 2, "li:0": 2, "b:0": 2, "ul:0 li:1": 2, "li:0 b:1": 2, "ul:0 li:1 li:1": 2, "ul:0 li:1 b:2": 2}


def test_top_k_monitor_is_exact_and_sends_less(spark):
    rng = np.random.default_rng(1)
    rows = [(e, f"s{s}", f"i{i}", float(rng.random() * (10 - i))) for e in range(60) for s in range(4) for i in range(8)]
    cells = spark.createDataFrame(rows, "epoch int, site string, item string, w double")
    final, log = neighbours.monitor_top_k(cells, 3)
    want = [r["item"] for r in neighbours.top_k(cells, 3).collect()]
    assert [x for x, _ in final] == want
    sent = {r["method"]: r["messages"] for r in log.collect()}
    assert sent["monitor"] < sent["ship_all"]


def test_samples(spark):
    stream = spark.range(5000).select(F.col("id").alias("pos"), (F.col("id") % 700).cast("string").alias("item"))
    sample, rate = neighbours.concise_sample(stream, 200)
    assert rate > 0 and sample.agg(F.sum(F.when(F.col("cnt") > 1, 2).otherwise(1))).first()[0] <= 200
    tx = spark.range(1000).select(F.col("id").alias("tid"), F.col("id").alias("seq"))
    recent = neighbours.online_sample(tx, 100, decay=0.99, now=1000).agg(F.avg("seq")).first()[0]
    assert neighbours.online_sample(tx, 100).count() == 100 and recent > 700


def test_planner(spark):
    tx = spark.createDataFrame([(i, i, ["a", "b", "c"]) for i in range(50)], "tid long, seq long, items array<string>")
    s = planner.shape(tx)
    assert (s.n, s.pairs, s.longest) == (50, 150, 3)
    assert planner.form(s, "0.001", "0.5") == "sequential" and planner.form(s, "0.5", "1") == "segments"
    assert planner.with_segments(tx, s, "0.5", "1").select("seg").distinct().count() >= 1


def test_sessions_repeats_and_interval_join(spark, tmp_path):
    rows = [(1, 1, "2024-01-01 00:00:01", "signup"), (1, 1, "2024-01-01 00:00:01", "signup"), (2, 1, "2024-01-01 00:02:00", "purchase"), (3, 2, "2024-01-01 00:00:05", "signup"), (4, 2, "2024-01-01 02:00:00", "purchase"), (5, 9, "2024-01-02 00:00:00", "view")]
    events = spark.createDataFrame(rows, "event_id long, user_id long, ts string, event_type string").withColumn("ts", F.to_timestamp("ts"))
    events.coalesce(1).write.parquet(str(tmp_path / "in"))

    def run(name, make):
        stream = spark.readStream.schema(events.schema).parquet(str(tmp_path / "in"))
        make(stream).writeStream.format("memory").queryName(name).outputMode("append").trigger(availableNow=True).start().awaitTermination()
        return spark.table(name).collect()

    assert sorted(r["items"] for r in run("sessions", lambda s: driver.session_baskets(s, "user_id", "event_type", "10 minutes", "1 minute"))) == [["purchase"], ["purchase", "signup"], ["signup"]]
    assert len(run("once", lambda s: driver.without_repeats(s, "event_id", "1 minute"))) == 5
    assert {r["event_id"] for r in run("joined", lambda s: driver.purchases_after_signup(s, "10 MINUTES", "1 minute"))} == {2}
