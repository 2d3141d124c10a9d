import numpy as np
import pytest
from pyspark.sql import functions as F

from basketflow.llm import ann_tree
from basketflow.session import table


def brute(rows, every, k=10):
    good = [(i, np.array(v, dtype=float)) for i, v in rows if v and None not in v and np.isfinite(np.array(v, dtype=float)).all() and any(v)]
    out = {}
    for i, v in good:
        if i % every == 0:
            d = sorted((float(np.sqrt(((v - w) ** 2).sum())), j) for j, w in good if j != i)
            out[i] = d[:k]
    return out


def found(df):
    out = {}
    for r in sorted(df.collect(), key=lambda r: (r["query_id"], r["rank"])):
        assert r["rank"] == len(out.setdefault(r["query_id"], [])) + 1
        out[r["query_id"]].append((r["score"], r["vec_id"]))
    return out


def recall(got, want):
    return sum(len({j for _, j in got.get(q, [])} & {j for _, j in v}) for q, v in want.items()) / sum(map(len, want.values()))


def test_recall_and_scores_on_the_whole_table(spark):
    df = table(spark, "/root/testdata/sf0.1", "embeddings")
    rows = [(r["vec_id"], r["embedding"]) for r in df.select("vec_id", "embedding").collect()]
    got, want = found(ann_tree.nearest(df, F.col("vec_id") % 100 == 0)), brute(rows, 100)
    assert recall(got, want) >= 0.9 and set(got) == set(want)
    at = {i: np.array(v, dtype=float) for i, v in rows}
    for q, v in got.items():
        assert v == sorted(v)
        for d, j in v:
            assert abs(d - np.sqrt(((at[q] - at[j]) ** 2).sum())) < 1e-12


@pytest.mark.parametrize(("chunk", "query_chunk"), [(20_000, 5_000), (7, 2)])
def test_all_leaves_give_the_exact_answer(spark, chunk, query_chunk):
    rng = np.random.default_rng(1)
    rows = [(i, rng.standard_normal(8).astype(np.float32).tolist()) for i in range(300)]
    rows += [(300 + i, rows[7][1]) for i in range(90)]
    rows += [(1000, None), (1010, [0.0] * 8), (1020, [float("nan")] * 8), (1030, [None] * 8), (1040, [1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    assert found(ann_tree.nearest(df, F.col("vec_id") % 10 == 0, recall=1.0, leaf=8, chunk=chunk, query_chunk=query_chunk)) == brute([r for r in rows if r[0] < 1000], 10)


def test_few_rows(spark):
    df = spark.createDataFrame([(0, [1.0, 2.0]), (1, [1.0, 3.0]), (2, [1.0, 1.0])], "vec_id long, embedding array<double>")
    assert found(ann_tree.nearest(df, F.col("vec_id") == 0)) == {0: [(1.0, 1), (1.0, 2)]}
    assert ann_tree.nearest(df.limit(0), F.col("vec_id") == 0).count() == 0
    assert ann_tree.nearest(df.limit(1), F.col("vec_id") == 0).count() == 0


def test_outliers_of_a_clustered_table_get_all_their_rows(spark):
    rng = np.random.default_rng(4)
    rows = [(i, v.tolist()) for g, v in enumerate(rng.standard_normal((60, 16))) for i in range(g * 40, g * 40 + 40)]
    rows += [(5000 + i, (60 * rng.standard_normal(16)).tolist()) for i in range(12)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = found(ann_tree.nearest(df, (F.col("vec_id") % 2 == 0) | (F.col("vec_id") >= 5000), leaf=2))
    assert len(got) == 1200 + 12 and all(len({j for _, j in v}) == 10 for v in got.values())


def test_ties_repeated_rows_rows_without_an_id_and_clashing_columns(spark):
    at = lambda x: [float(x), 1.0]
    rows = [(0, at(0), 1, "a"), (0, at(0), 1, "a"), (None, at(0), 1, "a")]
    rows += [(i, at(1), 1, "a") for i in range(20, 8, -1)] + [(5, at(0.5), 1, "a"), (5, at(0.5), 1, "a")]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, leaf int, chunk string")
    # 5 stands in two rows; of the twelve that tie for the other places the smallest ids win.
    got = [(r["rank"], r["vec_id"], r["score"]) for r in ann_tree.nearest(df, F.col("vec_id") == 0).orderBy("rank").collect()]
    assert got == [(1, 5, 0.5), (2, 5, 0.5), *[(3 + i, 9 + i, 1.0) for i in range(8)]]
    # An id with several vectors asks with one of them.
    several = spark.createDataFrame([(0, at(3)), (0, at(9)), (1, at(4)), (2, at(8))], "vec_id long, embedding array<double>")
    assert ann_tree.nearest(several, F.col("vec_id") == 0).count() == 2


def test_queries_of_a_leaf_in_chunks(spark):
    rng = np.random.default_rng(8)
    rows = [(i, v.tolist()) for i, v in enumerate(rng.standard_normal((400, 4)))]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    ask = lambda **how: found(ann_tree.nearest(df, F.col("vec_id") % 3 == 0, recall=1.0, leaf=50, **how))
    assert ask(query_chunk=4, chunk=10) == ask() == brute(rows, 3)
