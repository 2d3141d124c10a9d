"""Queries over the whole stream against brute force, on streams of several windows."""

from collections import Counter
from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import functions as F

from basketflow import catalog_windows as cw
from basketflow.functions.numbering import placed
from basketflow.functions.thresholds import min_count
from basketflow.operators.patterns import two_edge_patterns

NAMES = "abcde"


@pytest.fixture(scope="module")
def baskets():
    rng = np.random.default_rng(6)
    return [sorted(i for k, i in enumerate(NAMES) if rng.random() < (0.8 if k == t // 25 % 5 else 0.35)) or ["a"] for t in range(105)]


@pytest.fixture(scope="module")
def tx(spark, baskets):
    return spark.createDataFrame([(i, i, i + 1, b) for i, b in enumerate(baskets)], "tid long, seq long, place long, items array<string>").cache()


def subsets(window):
    return Counter(s for b in window for k in range(1, 6) for s in combinations(b, k))


@pytest.mark.parametrize("per", [None, 1, 3])
def test_closed_sets_of_every_window(tx, baskets, per):
    want = set()
    for end in range(10, 111, 10):
        window = baskets[max(0, end - 20) : end]
        frequent = {s: n for s, n in subsets(window).items() if n * 5 > len(window)}
        want |= {(end, s, n) for s, n in frequent.items() if not any(m == n and set(s) < set(t) for t, m in frequent.items())}
    assert {(r["win_end"], tuple(sorted(r["itemset"])), r["cnt"]) for r in cw.closed_monitor.monitor(tx, 20, 10, "0.2", slides_per_range=per)[0].collect()} == want


def test_change_and_drift_of_every_window(tx, baskets):
    parts = [baskets[a : a + 25] for a in range(0, 105, 25)]
    shares = [{s: n / len(p) for s, n in subsets(p).items() if n * 5 > len(p)} for p in parts]
    want = {(25 * k + 25, s): (shares[k - 1].get(s, 0), shares[k].get(s, 0)) for k in range(1, 5) for s in shares[k - 1] | shares[k]}
    got = {(r["win_end"], tuple(sorted(r["itemset"]))): (r["before"], r["after"]) for r in cw.changes(tx, 25, "0.2", 5).collect()}
    assert got.keys() == want.keys() and all(got[k] == pytest.approx(want[k]) for k in want)
    items = [Counter(i for b in p for i in b) for p in parts]
    far = {25 * k + 25: sum(abs(items[k][i] / items[k].total() - items[k - 1][i] / items[k - 1].total()) for i in NAMES) / 2 for k in range(1, 5)}
    assert {r["win_end"]: r["distance"] for r in cw.drifts(tx, 25).collect()} == pytest.approx(far)


def test_queries_reach_the_end_of_the_stream(spark, monkeypatch, baskets):
    seen = []
    rows = [(i, i, i + 1, b) for i, b in enumerate(baskets * 32)]
    long = spark.createDataFrame(rows, "tid long, seq long, place long, items array<string>")
    monkeypatch.setattr(cw, "stream", lambda spark, sf_dir: long)
    lattice = cw.windows.damped_lattice
    monkeypatch.setattr(cw.windows, "damped_lattice", lambda tx, *a: seen.append(tx.count()) or lattice(tx, *a))
    row = cw.damped_lattice_audit(spark, "").first()
    assert row["n_true"] > 0 and row["missed_heavy"] == row["under_weight"] == 0 and seen == [3360]
    weight = {tuple(r["itemset"].split("|")): r["weight"] for r in cw.damped_exact(spark, "").collect()}
    assert weight[("a",)] == pytest.approx(sum(0.999 ** (3360 - p) for _, _, p, b in rows if "a" in b), abs=1e-5)
    assert {r["win_end"] for r in cw.sliding_recomputed(spark, "").collect()} == set(range(500, 3501, 500))
    assert cw.item_drift(spark, "").agg(F.max("win_end")).first()[0] == 4000


def nodes_by_hand(window, theta):
    """The monitor's tree by definition, each support counted anew."""
    least = max(1, min_count(theta, len(window)))
    present = sorted({x for t in window for x in t})
    support = lambda s: sum(set(s) <= set(t) for t in window)
    out = {}

    def children(node, tails):
        frequent = [x for x in tails if support((*node, x)) >= least]
        for x in tails:
            look((*node, x), [y for y in frequent if y > x])
        return any(support((*node, x)) == support(node) for x in tails)

    def look(node, later):
        n = support(node)
        if n < least:
            out[node] = (n, "gateway")
        elif any(x < node[-1] and x not in node and support((*node, x)) == n for x in present):
            out[node] = (n, "unpromising")
        else:
            out[node] = (n, "intermediate" if children(node, later) else "closed")

    children((), present)
    return out


def test_boundary_nodes_and_moves(tx, baskets):
    _, classes, moved = cw.closed_monitor.monitor(tx, 20, 10, "0.2", slides_per_range=4)
    trees = {end: nodes_by_hand(baskets[max(0, end - 20) : end], "0.2") for end in range(10, 111, 10)}
    want = {(end, c): n for end, t in trees.items() for c, n in Counter(c for _, c in t.values()).items()}
    assert {(r["win_end"], r["class"]): r["nodes"] for r in classes.where("class <> 'looked at'").collect()} == want
    moves = Counter()
    for end in range(20, 111, 10):
        for s in trees[end - 10].keys() | trees[end].keys():
            a, b = (t[s][1] if s in t else "none" for t in (trees[end - 10], trees[end]))
            if a != b:
                moves[end, a, b] += 1
    assert {(r["win_end"], r["old"], r["new"]): r["nodes"] for r in moved.collect()} == dict(moves)


def test_places_follow_the_order_without_gaps(spark):
    rows = [(int(v), i) for i, v in enumerate(np.random.default_rng(2).integers(0, 40, 500))]
    got = placed(spark.createDataFrame(rows, "a long, b long"), ["a", "b"], "at", 0).collect()
    assert [(r["a"], r["b"]) for r in sorted(got, key=lambda r: r["at"])] == sorted(rows) and sorted(r["at"] for r in got) == list(range(500))


def test_two_edge_patterns(spark):
    rng = np.random.default_rng(5)
    rows = [(int(g), int(a), "ab"[a % 2], int(b), "ab"[b % 2]) for g, a, b in zip(rng.integers(0, 9, 60), rng.integers(0, 5, 60), rng.integers(0, 5, 60), strict=True)]
    want = {}
    for g in {r[0] for r in rows}:
        own = {r[1:] for r in rows if r[0] == g}
        found = {f"{la}->{lb}" for _, la, _, lb in own}
        for a, la, b, lb in own:
            for c, lc, d, ld in own:
                if b == c and a != d:
                    found.add(f"{la}->{lb}->{ld}")
                if a == c and b != d:
                    found.add(f"{la}->{min(lb, ld)}+{max(lb, ld)}")
                if b == d and a != c:
                    found.add(f"{min(la, lc)}+{max(la, lc)}->{lb}")
        for p in found:
            want[p] = want.get(p, 0) + 1
    edges = spark.createDataFrame(rows, "gid long, src long, src_label string, dst long, dst_label string")
    least = min_count("0.3", len({r[0] for r in rows}))
    assert {r["pattern"]: r["cnt"] for r in two_edge_patterns(edges, "0.3").collect()} == {p: n for p, n in want.items() if n >= least}


def test_tilted_cover_bounds_any_interval(spark):
    cells = spark.createDataFrame([(10, 0, ["a"], 3), (10, 10, ["a"], 4), (5, 20, ["a"], 2)], "grain long, cell_start long, itemset array<string>, cnt long")
    ask = lambda a, z: [(r["cnt"], r["cnt_upper"]) for r in cw.windows.tilted_query(cells, a, z).collect()]
    assert ask(0, 25) == [(9, 9)] and ask(5, 22) == [(4, 9)] and ask(12, 18) == [(0, 4)] and ask(30, 40) == []
