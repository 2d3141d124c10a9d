from collections import Counter
from fractions import Fraction
from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import functions as F

from basketflow.functions import itemsets as it
from basketflow.functions.thresholds import Limits, chernoff_error, chernoff_observations, min_count
from basketflow.operators import condensed, exact, items, measures, mining, segment_miners
from basketflow.operators.elimination import EliminationMiner, Packed, PairMiner
from basketflow.operators.lossy_miner import LossyMiner
from basketflow.sources import baskets, readers

SIX = ["ABDE", "BCE", "ABE", "ABC", "AC", "BC"]


def tx(spark, rows):
    return spark.createDataFrame([(i, i, sorted(set(r))) for i, r in enumerate(rows)], "tid long, seq long, items array<string>")


def told(df):
    return {tuple(r["itemset"]): r["cnt"] for r in df.collect()}


def skewed(n=300, seed=0, universe=12):
    rng = np.random.default_rng(seed)
    p = 1 / np.arange(1, universe + 1)
    return ["".join(chr(97 + x) for x in rng.choice(universe, rng.integers(0, 7), replace=False, p=p / p.sum())) for _ in range(n)]


def supports(rows, max_k=4):
    out = Counter()
    for t in rows:
        for k in range(1, max_k + 1):
            out.update(combinations(sorted(set(t)), k))
    return out


def test_worked_example_at_both_boundaries(spark):
    a = {("A",): 4, ("B",): 5, ("C",): 4}
    ge = a | {("E",): 3, ("A", "B"): 3, ("B", "C"): 3, ("B", "E"): 3}
    assert told(exact.levelwise(tx(spark, SIX), "0.5", boundary="ge")) == ge
    assert told(exact.levelwise(tx(spark, SIX), "0.5")) == a
    assert told(exact.growth(tx(spark, SIX), "0.5", boundary="ge")) == ge


@pytest.mark.parametrize("miner", ["levelwise", "growth", "vertical", "partition", "sample", "two_pass"])
def test_exact_miners_agree(spark, miner):
    rows = skewed(250)
    t = tx(spark, rows)
    run = {
        "levelwise": lambda: exact.levelwise(t, "0.05", 4), "growth": lambda: exact.growth(t, "0.05", max_k=4), "vertical": lambda: exact.vertical(t, "0.05", 4, shard_size=50),
        "partition": lambda: exact.partition_two_pass(t, "0.05", 3, 4), "sample": lambda: exact.sample_two_pass(t, "0.05", max_k=4)[0], "two_pass": lambda: mining.two_pass(t, "0.05", "0.5", max_k=4),
    }[miner]
    least = min_count("0.05", len(rows))
    assert told(run()) == {s: v for s, v in supports(rows).items() if v >= least}


def guarantee(rows, answer, c, theta, eps):
    true, n = supports(rows), len(rows)
    level = Fraction(theta) * n
    got = {tuple(r["itemset"]): (r["cnt"], r["cnt_upper"]) for r in answer.collect() if r["level"] <= 4}
    assert all(s in got for s, v in true.items() if v > level)
    assert all(true[s] > (1 - Fraction(eps)) * level and lo <= true[s] <= hi for s, (lo, hi) in got.items())
    assert c <= Limits.of(theta, eps).most_eliminations(n)


@pytest.mark.parametrize("shards", [1, 4])
def test_sequential_shards_keep_the_guarantee(spark, shards):
    rows = skewed(400, seed=2)
    s = mining.sequential(tx(spark, rows), "0.1", "0.5", shards=shards, max_k=4).summary
    guarantee(rows, mining.answer(s), s.meta.first()["c"], "0.1", "0.5")
    with pytest.raises(ValueError):
        mining.answer(s, "0.05")
    higher = told(mining.answer(s, "0.3"))
    assert all(k in higher for k, v in supports(rows).items() if v > 0.3 * len(rows))


@pytest.mark.parametrize("reduction", ["minimal", "budget"])
@pytest.mark.parametrize("keep", ["subtract", "full"])
def test_segments_keep_the_guarantee(spark, reduction, keep):
    rows = skewed(400, seed=5, universe=20)
    t = tx(spark, rows).withColumn("seg", F.floor(F.col("tid") / 80))
    s, plan = mining.segments(t, "0.1", "0.5", reduction, keep, max_k=4)
    guarantee(rows, mining.answer(s), plan.agg(F.sum("c_g")).first()[0], "0.1", "0.5")


def test_merge_and_rebound(spark):
    rows = skewed(400, seed=7, universe=20)
    parts = [mining.segments(tx(spark, rows).where(F.col("tid") % 2 == h).withColumn("seg", F.floor(F.col("tid") / 50)), "0.1", "1", max_k=4, items_first=False, alone=False)[0] for h in (0, 1)]
    one = mining.merge(parts)
    guarantee(rows, mining.answer(one), one.meta.first()["c"], "0.1", "1")
    x = sum(len(set(r)) * (len(set(r)) - 1) // 2 for r in rows)
    less = mining.rebound(one, x)
    guarantee(rows, mining.answer(less), less.meta.first()["c"], "0.1", "1")


def test_int_items_and_dictionary(spark):
    rows = skewed(200)
    ints, dictionary = baskets.encoded(tx(spark, rows))
    found = baskets.decoded(exact.levelwise(ints, "0.05", 3).select("itemset", "cnt"), dictionary)
    least = min_count("0.05", len(rows))
    assert told(found) == {s: v for s, v in supports(rows, 3).items() if v >= least}


def test_lossy_and_false_negative_bounds(spark):
    rows = skewed(600, seed=9)
    t = tx(spark, rows).withColumn("seg", F.floor(F.col("tid") / 60))
    true, n = supports(rows, 2), len(rows)
    ways = [segment_miners.lossy_itemsets(t, "0.1", "0.05", k=3, max_k=2, prune=prune) for prune in (True, False)]
    for shards, on_disk in ((1, False), (1, True), (3, False)):
        ways.append(segment_miners.lossy_answer(segment_miners.lossy_shards(t, "0.05", k=3, max_k=2, shards=shards, on_disk=on_disk), "0.1", "0.05", k=3))
    for found in ways:
        got = {tuple(r["itemset"]): (r["cnt"], r["cnt_upper"]) for r in found.collect()}
        assert all(s in got for s, v in true.items() if v > 0.1 * n)
        assert all(true[s] >= 0.05 * n and lo <= true[s] <= hi for s, (lo, hi) in got.items())
    got = told(segment_miners.false_negative_itemsets(t, "0.1", "0.1", k=1, max_k=2))
    assert all(v <= true[s] and true[s] >= 0.1 * n for s, v in got.items())
    assert sum(v > 0.1 * n for v in true.values()) * 0.9 <= len(got)


def test_majority(spark):
    for stream, want in (("abaca", [("a", 3)]), ("abc", []), ("", []), ("aabb", [])):
        assert [tuple(r) for r in items.majority(spark.createDataFrame([(x,) for x in stream], "item string")).collect()] == want


def test_hygiene_and_nulls(spark):
    rows = spark.createDataFrame([(1, "a"), (1, "a"), (1, None), (2, None)], "tid long, item string")
    assert {r["tid"]: r["items"] for r in baskets.build(rows).collect()} == {1: ["a"], 2: []}
    assert tuple(baskets.hygiene(rows).first()) == (4, 2, 1)
    with pytest.raises(Exception, match="more than 1 items"):
        baskets.build(spark.createDataFrame([(1, "a"), (1, "b")], "tid long, item string"), max_len=1).collect()
    empty = tx(spark, [])
    assert exact.levelwise(empty, "0.1").count() == 0 and mining.two_pass(empty, "0.1", "0.5").count() == 0


def test_closed_maximal_and_cover(spark):
    freq = exact.growth(tx(spark, SIX), "0.3", boundary="ge").cache()
    every, closed, top = told(freq), told(condensed.closed(freq)), told(condensed.maximal(freq))
    assert set(top) <= set(closed)
    for s, v in every.items():
        assert any(set(s) <= set(q) and w == v for q, w in closed.items())
    # The maximal sets of the halves don't give those of the whole, whose only one is in neither answer.
    halves = [["AB", "AB", "D", "D"], ["AC", "AC", "D", "E"]]
    one, two = ({"".join(x) for x in told(condensed.maximal(exact.levelwise(tx(spark, h), "0.5", boundary="ge")))} for h in halves)
    whole = {"".join(x) for x in told(condensed.maximal(exact.levelwise(tx(spark, halves[0] + halves[1]), "0.5", boundary="ge")))}
    assert one == {"AB", "D"} and two == {"AC"} and whole == {"A"}
    chosen = condensed.delta_cover(freq, 0.0).collect()
    assert {tuple(r["itemset"]) for r in chosen} == set(closed)


def test_sources(spark, tmp_path):
    (tmp_path / "b.txt").write_text("a b b\n\nc\n")
    assert sorted(len(r["items"]) for r in baskets.from_arrays(readers.text_baskets(spark, str(tmp_path / "b.txt"))).collect()) == [0, 1, 2]
    (tmp_path / "b.json").write_text('{"tid": 1, "items": ["x", "y"]}\n')
    assert readers.json_baskets(spark, str(tmp_path / "b.json")).first()["items"] == ["x", "y"]
    (tmp_path / "b.csv").write_text("tid,item\n1,x\n1,y\n")
    assert baskets.build(readers.csv_items(spark, str(tmp_path / "b.csv"))).first()["items"] == ["x", "y"]
    readers.write_levels(exact.levelwise(tx(spark, SIX), "0.3"), str(tmp_path / "levels"))
    assert (tmp_path / "levels" / "level=1").exists()


def test_narrowed_keeps_transactions_and_every_frequent_set(spark):
    rows = skewed(300, seed=4)
    t = tx(spark, rows)
    least = min_count("0.1", len(rows))
    narrow, singles = mining.narrowed(t, least)
    assert narrow.count() == len(rows) and told(singles) == {s: v for s, v in supports(rows, 1).items() if v >= least}
    want = {s: v for s, v in supports(rows, 4).items() if v >= least}
    assert told(exact.levelwise(narrow, "0.1", 4)) == want
    for segment in (None, "seg"):
        dealt = t.withColumn("seg", F.floor(F.col("tid") / 70))
        assert told(mining.two_pass(dealt, "0.1", "0.5", segment=segment, max_k=4)) == want


def test_measured_scans(spark):
    t = tx(spark, skewed(200)).cache()
    assert measures.scans(t, lambda x: x) == 1
    assert measures.scans(t, lambda x: mining.sequential(x, "0.1", "0.5", shards=2).rows) == 1
    assert measures.scans(t, lambda x: exact.vertical(x, "0.1")) >= 2


def test_eps_sweep_reads_the_stream_thrice_whatever_the_eps(spark):
    rows = skewed(400, seed=6)
    t = tx(spark, rows).withColumn("seg", F.floor(F.col("tid") / 100)).cache()
    assert measures.scans(t, lambda x: measures.eps_sweep(x, "0.1", ["0.1", "0.5", "1"])) <= 3
    small = it.compacted(t, ["seg"]).cache()
    assert small.count() < len(rows) and it.total(small) == len(rows)
    assert told(exact.levelwise(it.compacted(t), "0.1", at_least=min_count("0.1", len(rows)))) == told(exact.levelwise(t, "0.1"))
    for first in (True, False):
        (a, plan_a), (b, plan_b) = (mining.segments(x, "0.1", "0.5", items_first=first) for x in (t, small))
        assert told(mining.answer(a)) == told(mining.answer(b))
        assert sorted(map(tuple, plan_a.collect())) == sorted(map(tuple, plan_b.collect()))


@pytest.mark.parametrize("mode", ["fixed", "weighted", "mean"])
def test_pairs_in_bulk_are_those_of_each_arrival(mode):
    rng = np.random.default_rng(3)
    rows = [np.sort(rng.choice(40, 4 if mode == "fixed" else rng.integers(0, 7), replace=False)) for _ in range(3000)]
    limits = Limits.of("0.1", "0.5")
    one = EliminationMiner(limits, 4 if mode == "fixed" else None, "weighted" if mode == "fixed" else mode, max_k=2)
    bulk = PairMiner(limits, 4 if mode == "fixed" else None, "weighted" if mode == "fixed" else mode)
    for at in range(0, len(rows), 700):
        part = rows[at : at + 700]
        for r in part:
            one.add(tuple(r.tolist()))
        bulk.extend(Packed(np.array([len(r) for r in part]), np.concatenate(part)))
        assert {(s >> 32, s & 0xFFFFFFFF): v for s, v in bulk.held.items()} == one.levels[2]
        assert (bulk.n, bulk.c, bulk.peak_pairs, bulk.longest_buffer) == (one.n, one.c, one.peak_pairs, max(one.longest_buffer, len(one.buffer)))
    assert one.c > 5


def test_replayed_pairs_take_every_copy_to_one_shard(spark):
    rows = skewed(500, seed=8, universe=30)
    for shards, times in ((1, (1, 3)), (4, (1, 2, 7)), (40, (1, 3))):
        told_rows = mining.replayed_pairs(tx(spark, rows), "0.1", "0.5", times, shards).collect()
        groups = {g: [] for g in range(shards)}
        for r in tx(spark, rows).select(F.pmod(F.xxhash64("tid"), F.lit(shards)).alias("g"), "tid", "items").orderBy("tid").collect():
            groups[r["g"]].append(tuple(r["items"]))
        assert len(told_rows) == shards * len(times)
        for r in told_rows:
            miner = EliminationMiner(Limits.of("0.1", "0.5"), max_k=2)
            for copy in range(r["times"]):
                for items_ in groups[(r["shard"] + copy) % shards]:
                    miner.add(items_)
            assert (r["n"], r["c"], r["peak_pairs"]) == (miner.n, miner.c, miner.peak_pairs)


def plain_false_negative(stream, theta, delta):
    held, n = {}, 0
    for x in stream:
        n += 1
        held[x] = held.get(x, 0) + 1
        if len(held) > chernoff_observations(theta, delta):
            least = (float(theta) - chernoff_error(theta, delta, n)) * n
            held = {k: v for k, v in held.items() if v >= least}
    return held


def test_false_negative_miners_of_several_deltas_in_one_pass(spark):
    rng = np.random.default_rng(5)
    stream = [f"w{int(x)}" for x in np.minimum(rng.zipf(1.2, 30_000), 5_000)]
    for delta in ("0.01", "0.5"):
        miner, names = items.FalseNegativeMiner("0.02", delta), sorted(set(stream))
        codes = np.searchsorted(names, stream)
        for at in range(0, len(codes), 7_001):
            miner.extend(codes[at : at + 7_001], len(names))
        assert {names[c]: v for c, v in zip(*map(np.ndarray.tolist, miner.held()), strict=True)} == plain_false_negative(stream, "0.02", delta)
    rows = spark.createDataFrame([(i, x) for i, x in enumerate(stream)], "pos long, item string")
    shards = [[] for _ in range(3)]
    for r in rows.select(F.pmod(F.xxhash64("pos"), F.lit(3)).alias("s"), "item").orderBy("pos").collect():
        shards[r["s"]].append(r["item"])
    each = items.false_negative_each(rows, "0.02", ["0.01", "0.5"], shards=3).collect()
    for delta in ("0.01", "0.5"):
        sums = Counter()
        for part in shards:
            sums.update(plain_false_negative(part, "0.02", delta))
        assert {r["item"]: r["cnt"] for r in each if r["delta"] == delta} == {x: v for x, v in sums.items() if v >= 600}


def test_replayed_miners_equal_each_arrival(spark):
    rows = skewed(600, seed=9, universe=14)
    groups = {g: [] for g in range(3)}
    for r in tx(spark, rows).select(F.pmod(F.xxhash64("tid"), F.lit(3)).alias("g"), "tid", "items").orderBy("tid").collect():
        groups[r["g"]].append(tuple(r["items"]))
    for theta, eps, max_k in (("0.01", "0.5", 3), ("0.1", "0.9", 3), ("0.1", "0.9", 4)):
        done = mining.sequential(tx(spark, rows), theta, eps, shards=3, max_k=max_k, times=5)
        lossy = segment_miners.lossy_shards(tx(spark, rows), "0.02", k=2, max_k=max_k, shards=3, on_disk=True, times=5).cache()
        for shard in range(3):
            one, plain = EliminationMiner(Limits.of(theta, eps), max_k=max_k), LossyMiner(100, 2, max_k, on_disk=True)
            for copy in range(5):
                for t in groups[(shard + copy) % 3]:
                    one.add(t)
                    plain.add(t)
            most = max(one.longest_buffer, len(one.buffer))
            one.flush(alone=False)
            plain.close()
            got = done.rows.where(F.col("shard") == shard)
            assert {tuple(r["itemset"]): r["cnt"] for r in got.where("kind = 'set'").collect()} == {s: v for level in one.levels.values() for s, v in level.items()}
            assert got.where("kind = 'meta'").select("n", "c", "held", "buffer").collect() == [(one.n, one.c, one.peak_pairs, most)]
            own = lossy.where(F.col("shard") == shard)
            assert {tuple(r["itemset"]): (r["cnt"], r["missed"]) for r in own.where("kind = 'set'").collect()} == plain.held
            assert own.where("kind = 'meta'").select("n", "segments", "buffered", "counted", "entries").collect() == [(plain.n, plain.segments, plain.peak_buffer, plain.peak_counted, plain.peak_entries)]
