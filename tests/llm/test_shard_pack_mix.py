import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from basketflow.llm import best_fit, kd_shards, mixing

DOC = "doc_id long, text string, lang string, source string, n_chars long, shard int, rank int"
ODD = [
    (1, None, None, None, None, 9, 9),
    (2, "", "en", "src1", 0, 9, 9),
    (3, "a b c", "en", "src1", 5, 9, 9),
    (3, "a b c", "en", "src1", 5, 9, 9),
    (4, "é" * 3000, "fr", "", 3000, 9, 9),
    (5, " \n\t ", "xx", "srcx", 4, 9, 9),
    (6, "word " * 20000, "de", "src2", 100000, 9, 9),
]


def odd(spark):
    return spark.createDataFrame(ODD, DOC)


def many(spark, n=600, seed=3):
    rng = np.random.default_rng(seed)
    rows = []
    for i in range(n):
        hot = rng.random() < 0.33
        text = "the same copy of a text" if hot and rng.random() < 0.8 else " ".join(f"w{v}" for v in rng.integers(0, 500, rng.integers(1, 80)))
        rows.append((i, text, ["en", "de", "fr"][int(rng.integers(3))], "src0" if hot else f"src{rng.integers(1, 12)}", len(text)))
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")


def test_shards_are_near_equal_and_gapless(spark):
    rows = kd_shards.shard(many(spark), 8).collect()
    assert len(rows) == 600
    size, slots = Counter(), defaultdict(list)
    for r in rows:
        size[r["shard"]] += r["size"]
        slots[r["shard"]].append(r["slot"])
    assert sorted(size) == list(range(8))
    mean = sum(size.values()) / 8
    assert max(abs(v - mean) for v in size.values()) < 0.08 * mean
    assert all(sorted(v) == list(range(len(v))) for v in slots.values())


def test_shards_keep_small_groups_whole(spark):
    docs = [(i, f"text {i // 3} " * 8, "en", f"src{i % 4}", 1) for i in range(900)]
    rows = kd_shards.shard(spark.createDataFrame(docs, "doc_id long, text string, lang string, source string, n_chars long"), 8).collect()
    by = defaultdict(set)
    for r in rows:
        by[r["text_crc32"]].add(r["shard"])
    assert all(len(v) == 1 for v in by.values())


def test_shards_odd_rows_and_empty(spark):
    rows = kd_shards.shard(odd(spark), 3).collect()
    assert Counter(r["doc_id"] for r in rows) == Counter(r[0] for r in ODD)
    assert {r["size"] for r in rows if r["doc_id"] == 1} == {1} and {r["text_crc32"] for r in rows if r["doc_id"] == 4} == {zlib.crc32(("é" * 3000).encode())}
    assert kd_shards.shard(odd(spark).limit(0), 3).count() == 0
    assert len({r["shard"] for r in kd_shards.shard(many(spark), target_bytes=8000).collect()}) >= 5


def one_by_one(lengths, capacity):
    """Best-fit decreasing, each piece against all open bins."""
    left = []
    for s in sorted(lengths, reverse=True):
        fit = [(c, i) for i, c in enumerate(left) if c >= s]
        if fit:
            left[min(fit)[1]] -= s
        else:
            left.append(capacity - s)
    return len(left), sorted(left)


@pytest.mark.parametrize("seed", range(12))
def test_plan_equals_best_fit_one_by_one(seed):
    rng = np.random.default_rng(seed)
    capacity = int(rng.integers(3, 60))
    lengths = rng.integers(1, capacity + 1, int(rng.integers(1, 300))).tolist()
    used = defaultdict(list)
    for size, lo, hi, first, each, base in best_fit.plan(Counter(lengths), capacity):
        for k in range(hi - lo):
            used[first + k // each].append((base + k % each * size, size))
    for spans in used.values():
        at = 0
        for offset, size in sorted(spans):
            assert offset == at
            at += size
        assert at <= capacity
    n, left = one_by_one(lengths, capacity)
    assert len(used) == n and sorted(capacity - sum(s for _, s in v) for v in used.values()) == left
    assert Counter(s for v in used.values() for _, s in v) == Counter(lengths)


def test_pack_matches_tokenizers_and_round_trips(spark):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(best_fit.tokenizer_path("byte_bpe_50k.json"))
    extra = [(7, "tab\tand  spaces   <|endoftext|> ünï 漢字 😀 don't 123,456", "en", "s", 1, 0, 0), (8, " " * 5000 + "x", "en", "s", 1, 0, 0)]
    docs = spark.createDataFrame(ODD + extra, DOC)
    pieces = best_fit.tokenized(docs, keep_ids=True)
    packed = best_fit.pack(pieces)
    rows = packed.collect()
    seqs = {r["sequence_id"]: np.frombuffer(r["ids"], "<u4") for r in best_fit.sequences(packed).collect()}
    assert all(len(v) <= 1024 for v in seqs.values())
    by = defaultdict(list)
    for r in rows:
        ids = seqs[r["sequence_id"]][r["offset"] : r["offset"] + r["length"]]
        assert zlib.crc32(ids.tobytes()) == r["ids_crc32"]
        by[r["doc_id"]].append((r["start"], ids.tolist()))
    for doc, text, *_ in {r[0]: r for r in ODD + extra}.values():
        want = [*t.encode(text or "", add_special_tokens=False).ids, 2]
        got = sorted(by[doc])
        copies = sum(r[0] == doc for r in ODD + extra)
        assert sum((ids for _, ids in got[::copies]), []) == want
    assert best_fit.pack(best_fit.tokenized(docs.limit(0))).count() == 0


def fill(cap, weight, budget):
    """Water-filling by raising the level until the budget is gone."""
    out, left = {k: 0.0 for k in cap}, budget
    open_ = {k for k in cap if weight[k] > 0}
    while open_ and left > 1e-9:
        per = left / sum(weight[k] for k in open_)
        full = {k for k in open_ if cap[k] - out[k] <= per * weight[k] + 1e-12}
        if not full:
            for k in open_:
                out[k] += per * weight[k]
            break
        for k in full:
            left -= cap[k] - out[k]
            out[k] = cap[k]
        open_ -= full
    return out


def test_mix_meets_the_budgets(spark):
    docs = many(spark)
    chosen = mixing.mix(docs, of_all=0.7, max_epochs=3).collect()
    rows = docs.collect()
    leaf = Counter()
    for r in rows:
        n = int(r["source"][3:]) % 4
        leaf[f"domain{n}", r["lang"], r["source"]] += len(r["text"].split())
    total = int(sum(leaf.values()) * 0.7)
    got = Counter()
    for r in chosen:
        got[r["domain"], r["lang_node"], r["source_node"]] += r["n_tokens"]
    caps = {k: v * 3 for k, v in leaf.items()}
    domains = Counter()
    for k, v in caps.items():
        domains[k[0]] += v
    want = fill(domains, {d: mixing.DOMAIN_WEIGHTS[d] for d in domains}, total)
    for d, budget in want.items():
        langs = Counter()
        for k, v in caps.items():
            if k[0] == d:
                langs[k[1]] += v
        for lang, b in fill(langs, {x: mixing.LANG_WEIGHTS[x] for x in langs}, budget).items():
            sources = {k[2]: v for k, v in caps.items() if k[:2] == (d, lang)}
            for s, b2 in fill(sources, dict.fromkeys(sources, 1), b).items():
                assert b2 - 3 <= got[d, lang, s] <= b2 + 80, (d, lang, s)
    times = Counter(r["doc_id"] for r in chosen)
    assert max(times.values()) <= 3
    assert Counter(map(tuple, mixing.mix(docs, of_all=0.7, max_epochs=3).collect())) == Counter(map(tuple, chosen))


def test_mix_odd_rows(spark):
    assert mixing.mix(odd(spark).limit(0)).count() == 0
    everything = mixing.mix(odd(spark), of_all=100.0, max_epochs=2).collect()
    assert Counter(r["doc_id"] for r in everything if r["n_tokens"])[3] == 4
    assert mixing.mixed_documents(odd(spark)).columns == ["doc_id", "text", "lang", "source", "n_chars"]


def test_mix_with_a_plan_too_large_to_broadcast(spark, monkeypatch):
    docs = many(spark)
    want = Counter(map(tuple, mixing.mix(docs).collect()))
    monkeypatch.setattr(mixing, "MOST_BROADCAST", 0)
    assert Counter(map(tuple, mixing.mix(docs).collect())) == want
