import hashlib
from collections import Counter

import numpy as np
import pytest

from basketflow.llm import substring_dedup as sd
from basketflow.llm.fm_index import FMIndex
from basketflow.session import table


def brute(rows, window):
    """Every window of every document in a dictionary."""
    least, words = {}, [(d, (t or "").encode().split()) for d, t in rows]
    for d, w in words:
        for i in range(len(w) - window + 1):
            key = tuple(w[i : i + window])
            least[key] = min(d, least.get(key, d))
    out = Counter()
    for d, w in words:
        gone = [False] * len(w)
        for i in range(len(w) - window + 1):
            if least[tuple(w[i : i + window])] < d:
                gone[i : i + window] = [True] * window
        kept = [x for x, g in zip(w, gone, strict=True) if not g]
        out[d, len(w), sum(gone), hashlib.sha256(b" ".join(kept)).hexdigest()] += 1
    return out


def result(df):
    return Counter((r["doc_id"], r["n_words"], r["n_removed"], r["kept_sha256"]) for r in df.collect())


@pytest.mark.parametrize("seed", range(150))
def test_matching_statistics_against_brute_force(seed):
    rng = np.random.default_rng(seed)
    sigma, most = int(rng.integers(1, 6)), int(rng.integers(1, 8))
    texts = [rng.integers(1, sigma + 1, int(rng.integers(0, 20))) for _ in range(int(rng.integers(1, 6)))]
    symbols = np.concatenate([np.append(t, 0) for t in texts]).astype(np.int64)
    index = FMIndex(symbols, most + 1)
    asked = [rng.integers(1, sigma + 2, int(rng.integers(0, 15))) for _ in range(3)]
    flat = np.concatenate(asked).astype(np.int64)
    flat = np.where(flat <= symbols.max(initial=0), flat, -1)
    ends = np.cumsum([len(q) for q in asked])
    starts = ends - [len(q) for q in asked]
    got = {}
    for _, at, n, left, right in index.matching(flat, starts, ends, most):
        for a, length, lo, hi in zip(at, n, left, right, strict=True):
            got[a] = length
            if length:
                pattern = flat[a : a + length].tolist()
                assert sorted(index.suffixes[lo:hi]) == [i for i in range(len(symbols)) if symbols[i : i + length].tolist() == pattern]
    for s, e in zip(starts, ends, strict=True):
        for i in range(s, e):
            best = max([m for m in range(1, min(most, e - i) + 1) if any(symbols[j : j + m].tolist() == flat[i : i + m].tolist() for j in range(len(symbols)))], default=0)
            assert got[i] == best


@pytest.mark.parametrize("hot", [400_000, 150])
def test_small_windows_against_brute_force(spark, hot):
    rng = np.random.default_rng(5)
    passages = [" ".join(f"p{v}" for v in rng.integers(0, 50, 40)) for _ in range(6)]
    rows = [(1000, None), (1001, ""), (1002, " \t\n"), (1003, "a b c"), (1003, "a b c"), (1004, "x " * 500), (1005, "x " * 700), (1006, "é x " * 300)]
    for i in range(160):
        parts = [" ".join(f"w{v}" for v in rng.integers(0, 30, rng.integers(0, 60)))]
        for _ in range(int(rng.integers(0, 3))):
            parts.insert(int(rng.integers(0, len(parts) + 1)), passages[int(rng.integers(6))])
        rows.append((int(rng.integers(0, 120)), (" " if i % 2 else "\n").join(parts)))
    rows += [(i, rows[20][1]) for i in range(300, 320)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert result(sd.removed(docs, window=20, shard_words=hot)) == brute(rows, 20)


def test_whole_table_against_brute_force(spark):
    docs = table(spark, "/root/testdata/sf0.01", "documents").select("doc_id", "text")
    assert result(sd.removed(docs)) == brute([tuple(r) for r in docs.collect()], 50)


def test_empty_and_pipeline_form(spark):
    docs = table(spark, "/root/testdata/sf0.001", "documents")
    assert sd.removed(docs.limit(0)).count() == 0
    out = sd.without_repeats(docs)
    assert out.columns == ["doc_id", "text", "lang", "source", "n_chars"]
    kept = {r["doc_id"]: len(r["text"].encode().split()) for r in out.collect()}
    want = {r["doc_id"]: r["n_words"] - r["n_removed"] for r in sd.removed(docs).collect() if r["n_words"] > r["n_removed"] or not r["n_words"]}
    assert kept == want


def test_rows_without_an_id_clashing_columns_and_a_very_long_text(spark):
    long = " ".join(f"w{i % 977}x{i % 1013}" for i in range(400_000))
    passage = " ".join(f"p{i}" for i in range(60))
    rows = [(None, passage, 1, "a"), (2, passage + " two", 1, "a"), (3, "three " + passage, 1, "a"), (None, passage, 1, "a"), (4, long, 1, "a"), (5, "x " + long, 1, "a"), (6, None, 1, "a")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, anchor long, words string")
    got = sorted(((r["doc_id"] or 0), r["n_words"], r["n_removed"]) for r in sd.removed(docs).collect())
    assert got == [(0, 60, 0), (0, 60, 0), (2, 61, 0), (3, 61, 60), (4, 400_000, 0), (5, 400_001, 400_000), (6, 0, 0)]
