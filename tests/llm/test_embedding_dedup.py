import numpy as np
import pytest

from basketflow.llm import embedding_dedup as ed
from basketflow.session import table


def brute(rows, threshold=0.9):
    """rows: (vec_id, vector); the whole cosine matrix."""
    good = [(i, np.array(v, dtype=float)) for i, v in rows if v and None not in v and np.isfinite(np.array(v, dtype=float)).all() and any(v)]
    out = {i: (0, i, True) for i, _ in rows}
    if not good:
        return out
    ids, x = [g[0] for g in good], np.array([g[1] for g in good])
    near = ed.cosines(x, x) >= threshold
    np.fill_diagonal(near, False)
    label = {i: i for i in ids}
    for k, i in enumerate(ids):
        todo, seen = [k], {k}
        while todo:
            for j in np.flatnonzero(near[todo.pop()]):
                if j not in seen:
                    seen.add(j)
                    todo.append(j)
        label[i] = min(ids[j] for j in seen)
    return out | {i: (int(near[k].sum()), label[i], label[i] == i) for k, i in enumerate(ids)}


def result(df):
    return {r["vec_id"]: (r["n_links"], r["component_id"], r["kept"]) for r in df.collect()}


def clustered(n, dims=16, seed=0):
    rng = np.random.default_rng(seed)
    rows, at = [], 0
    for size in (n // 3, 20, 10, 5, 3, 2, 2):
        base = rng.standard_normal(dims)
        for _ in range(size):
            rows.append((at, (base + 0.12 * rng.standard_normal(dims) * rng.random()).astype(np.float32).tolist()))
            at += 1
    while at < n:
        rows.append((at, rng.standard_normal(dims).astype(np.float32).tolist()))
        at += 1
    ids = rng.permutation(n)
    return [(int(ids[i]), v) for i, v in rows]


@pytest.mark.parametrize(("block", "window"), [(1024, 64), (30, 8)])
def test_against_brute_force(spark, block, window):
    rows = clustered(400)
    rows += [(1000, None), (1001, [0.0] * 16), (1002, [float("nan")] + [1.0] * 15), (1003, [None] + [1.0] * 15), (1004, [float("inf")] * 16), (1005, []), (1006, rows[0][1]), (1007, rows[0][1])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    assert result(ed.dedup(df, block=block, window=window)) == brute(rows)


def test_many_partitions_have_no_seams(spark, monkeypatch):
    monkeypatch.setattr(ed, "ROWS_PER_PARTITION", 200)
    rows = clustered(600, seed=4)
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    assert result(ed.dedup(df, window=16)) == brute(rows)


def test_whole_table(spark):
    df = table(spark, "/root/testdata/sf0.01", "embeddings")
    assert result(ed.dedup(df)) == brute([(r["vec_id"], r["embedding"]) for r in df.collect()])


def test_empty_repeated_and_doubles(spark):
    df = spark.createDataFrame([(1, [1.0, 0.0]), (1, [1.0, 0.0]), (2, [1.0, 0.1]), (3, [0.0, 1.0])], "vec_id long, embedding array<double>")
    assert sorted(map(tuple, ed.dedup(df).collect())) == [(1, 1, 1, True), (1, 1, 1, True), (2, 1, 1, False), (3, 0, 3, True)]
    assert ed.dedup(df.limit(0)).count() == 0


def planted(n, pairs, dims, seed=2):
    """Random vectors, of which the first ``pairs`` have one partner each at cosine 0.905."""
    rng = np.random.default_rng(seed)
    x = rng.standard_normal((n, dims))
    x /= np.linalg.norm(x, axis=1)[:, None]
    side = rng.standard_normal((pairs, dims))
    side -= (side * x[:pairs]).sum(1)[:, None] * x[:pairs]
    y = 0.905 * x[:pairs] + np.sqrt(1 - 0.905**2) * side / np.linalg.norm(side, axis=1)[:, None]
    return [(i, v.tolist()) for i, v in enumerate(np.concatenate([x, y]))]


def test_isolated_pairs_are_found_in_narrow_windows(spark):
    df = spark.createDataFrame(planted(6000, 400, 64), "vec_id long, embedding array<double>")
    links = {r["vec_id"]: r["n_links"] for r in ed.dedup(df, window=2).collect()}
    assert sum(links[i] > 0 for i in range(400)) >= 398


def test_passes_grow_with_the_rows():
    x = np.random.default_rng(3).standard_normal((4000, 64))
    found = [ed.passes_for(x, n, ed.WINDOW, 0.9) for n in (4000, 50_000, 300_000, 1_000_000)]
    assert found == sorted(found) and found[0] == ed.PASSES and found[-1] >= 50
    assert ed.passes_for(x + 1, 1_000_000, ed.WINDOW, 0.9) > found[-1]  # vectors in a cone share more signs


def test_rows_without_an_id_repeated_rows_and_clashing_columns(spark):
    a, b, c = [1.0, 0.0, 0.2], [1.0, 0.0, 0.21], [0.0, 1.0, 0.0]
    rows = [(None, a, 1, "x"), (None, a, 1, "x"), (3, a, 1, "x"), (3, a, 1, "x"), (1, b, 1, "x"), (7, c, 1, "x"), (8, None, 1, "x")]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, node long, component string")
    got = sorted(((r["vec_id"] or 0), r["n_links"], r["component_id"] or 0, r["kept"]) for r in ed.dedup(df).collect())
    assert got == [(0, 0, 0, True), (0, 0, 0, True), (1, 1, 1, True), (3, 1, 1, False), (3, 1, 1, False), (7, 0, 7, True), (8, 0, 8, True)]
    nameless = ed.dedup(df.where("vec_id IS NULL")).collect()
    assert [tuple(r) for r in nameless] == [(None, 0, None, True)] * 2
