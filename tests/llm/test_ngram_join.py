from collections import Counter, defaultdict

import numpy as np
import pytest

from basketflow.llm import ngram_join
from basketflow.session import table


def grams(text):
    w = (text or "").encode().split()
    return frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])


def brute(rows, threshold=0.8):
    """All pairs of documents, on full sets; rows that share a doc_id and a set are told apart by place only."""
    sets = [grams(t) for _, t in rows]
    places = defaultdict(list)
    for i, s in enumerate(sets):
        for g in s:
            places[g].append(i)
    near = [set() for _ in rows]
    for i, s in enumerate(sets):
        common = Counter(j for g in s for j in places[g] if j > i)
        for j, n in common.items():
            if n >= threshold * (len(s) + len(sets[j]) - n) - 1e-9:
                near[i].add(j)
                near[j].add(i)
    label = list(range(len(rows)))
    for i in range(len(rows)):
        todo, seen = [i], {i}
        while todo:
            for j in near[todo.pop()]:
                if j not in seen:
                    seen.add(j)
                    todo.append(j)
        label[i] = min(rows[k][0] for k in seen)
    return Counter((rows[i][0], label[i], len(near[i]), len({sets[j] for j in near[i]} - {sets[i]})) for i in range(len(rows)))


def result(df):
    return Counter((r["doc_id"], r["class_id"], r["n_links"], r["n_linked_texts"]) for r in df.collect())


@pytest.mark.parametrize("block", [1_000_000, 6_000])
def test_small_against_brute_force(spark, block):
    rng = np.random.default_rng(9)
    rows = [(900, None), (901, ""), (902, "one two"), (903, "one two"), (903, "one two"), (904, "a a a a a a a a"), (905, "a a a a a a"), (906, "w " * 30000)]
    for base in range(8):
        words = [f"b{base}w{v}" for v in rng.integers(0, 400, 120)]
        for k in range(60 if base == 0 else 6):
            w = list(words)
            for _ in range(int(rng.integers(0, 5))):
                w[int(rng.integers(len(w)))] = f"x{rng.integers(1000)}"
            rows.append((base * 100 + k, " ".join(w)))
    rows += [(700 + k, rows[20][1]) for k in range(15)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert result(ngram_join.join(docs, block_grams=block)) == brute(rows)


def test_whole_table_against_brute_force(spark):
    docs = table(spark, "/root/testdata/sf0.01", "documents")
    rows = [tuple(r) for r in docs.select("doc_id", "text").collect()]
    want = brute(rows)
    assert result(ngram_join.join(docs)) == want
    kept = [r["doc_id"] for r in ngram_join.one_of_each(docs).collect()]
    assert sorted(kept) == sorted({d for d, c, _, _ in want if d == c})


def test_empty_and_repeated_rows(spark):
    docs = table(spark, "/root/testdata/sf0.001", "documents")
    assert ngram_join.join(docs.limit(0)).count() == 0
    twice = docs.union(docs)
    assert ngram_join.one_of_each(twice).count() == ngram_join.one_of_each(docs).count()


@pytest.mark.parametrize(("threshold", "recall"), [(0.8, 0.9999), (0.5, 0.99), (0.95, 0.999999), (0.3, 0.9)])
def test_banding_reaches_the_recall(threshold, recall):
    bands, rows = ngram_join.bands_for(threshold, recall)
    assert 1 - (1 - threshold**rows) ** bands >= recall
    assert rows < ngram_join.bands_for(0.95, recall)[1] or threshold == 0.95


def test_clashing_columns_and_a_very_long_text(spark):
    long = " ".join(f"w{i % 977}x{i % 1013}" for i in range(1_200_000))
    rows = [(1, long, "b", 0, 1), (2, long + " end", "b", 0, 1), (3, "short text", "c", 0, 1), (4, None, None, 0, 1)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, component string, node long, h long")
    assert {(r["doc_id"], r["class_id"], r["n_links"]) for r in ngram_join.join(docs).collect()} == {(1, 1, 1), (2, 1, 1), (3, 3, 0), (4, 4, 0)}
    assert sorted(r["doc_id"] for r in ngram_join.one_of_each(docs).collect()) == [1, 3, 4]


def test_rows_without_an_id_and_ids_with_several_texts(spark):
    words = [[f"t{k}w{i}" for i in range(60)] for k in range(6)]
    near = [" ".join([*w[:-1], "other"]) for w in words]
    text = [" ".join(w) for w in words]
    rows = [(None, text[0]), (None, text[0]), (None, near[0]), (None, text[1]), (5, near[1]), (None, text[2]), (None, ""), (None, None)]
    rows += [(7, text[3]), (2, near[3]), (7, text[4]), (7, text[4]), (8, text[5]), (8, near[5]), (8, ""), (8, ""), (9, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = Counter((r["doc_id"], r["text"]) for r in ngram_join.one_of_each(docs).collect())
    either = [Counter([(None, a), (8, b)]) for a in (text[0], near[0]) for b in (text[5], near[5])]
    rest = Counter([(5, near[1]), (None, text[2]), (None, ""), (None, None), (2, near[3]), (7, text[4]), (8, ""), (9, None)])
    assert got in [e + rest for e in either]
    links = Counter((r["doc_id"], r["class_id"], r["n_links"]) for r in ngram_join.join(docs).collect() if r["doc_id"] is None)
    assert links == Counter({(None, None, 2): 3, (None, 5, 1): 1, (None, None, 0): 3})
