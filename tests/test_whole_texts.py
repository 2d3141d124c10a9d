"""Queries over whole texts and sets of every size against brute force, on a small table of documents."""

from collections import Counter
from itertools import combinations

import numpy as np
import pytest

import __spark_entry__ as entry


@pytest.fixture(scope="module")
def texts(spark, tmp_path_factory):
    rng = np.random.default_rng(8)
    # The frequent words come last, after 60 words of each document's own.
    rows = [(d, " ".join([*(f"own{d}x{i}" for i in range(60)), *(f"w{i}" for i in range(7) if rng.random() < 0.85)])) for d in range(40)]
    folder = tmp_path_factory.mktemp("whole")
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(str(folder / "documents.parquet"))
    return str(folder), [set(t.split()) for _, t in rows]


def every_set(baskets, theta):
    frequent = [i for i, n in Counter(i for b in baskets for i in b).items() if n > theta * len(baskets)]
    found = Counter(s for b in baskets for k in range(1, 8) for s in combinations(sorted(b & set(frequent)), k))
    return {(len(s), "|".join(s), n) for s, n in found.items() if n > theta * len(baskets)}


@pytest.mark.parametrize("name", ["growth_words_full", "levelwise_encoded", "two_pass_exact_words"])
def test_every_level_of_whole_texts(spark, texts, name):
    folder, baskets = texts
    want = every_set(baskets, 0.4)
    assert max(level for level, _, _ in want) > 3
    assert {(r["level"], r["itemset"], r["cnt"]) for r in entry.queries()[name](spark, folder).collect()} == want
