import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

corpus_pipeline = pytest.importorskip("corpus_pipeline")
from basketflow.llm import best_fit  # noqa: E402
from basketflow.session import table  # noqa: E402
from tests.llm.test_ngram_join import brute as near  # noqa: E402
from tests.llm.test_substring_dedup import brute as repeats  # noqa: E402

SF = "/root/testdata/sf0.001"


def test_stages_against_brute_force(spark):
    docs = table(spark, SF, "documents")
    at, kept = docs, {}
    for name, stage in corpus_pipeline.STAGES:
        before = {r["doc_id"]: r["text"] for r in at.collect()}
        at = stage(spark, at, SF)
        if name != "best_fit":
            assert at.columns == docs.columns
        rows = at.collect()
        at = spark.createDataFrame(rows, at.schema)
        if name == "language_id":
            assert {r["doc_id"] for r in rows} == {d for d, t in before.items() if any(c.isalpha() for c in t or "")}
        elif name == "ngram_join":
            assert sorted(r["doc_id"] for r in rows) == sorted(d for d, c, _, _ in near(list(before.items())) if d == c)
        elif name == "substring_dedup":
            want = {d: n - gone for d, n, gone, _ in repeats(list(before.items()), 50) if n - gone}
            assert {r["doc_id"]: len(r["text"].split()) for r in rows} == want
        elif name == "mixing":
            assert {r["doc_id"] for r in rows} <= set(before) and all(r["text"] == before[r["doc_id"]] for r in rows)
            kept = Counter(r["doc_id"] for r in rows)
        else:
            encode = best_fit.encoder(best_fit.tokenizer_path("byte_bpe_50k.tiktoken"), best_fit.tokenizer_path("byte_bpe_50k.json"))
            want = Counter()
            for d, times in kept.items():
                ids = np.array([*encode(before[d]), 2], dtype="<u4")
                starts = best_fit.cut_points(len(ids))
                for k, (a, z) in enumerate(zip(starts, [*starts[1:], len(ids)], strict=True)):
                    want[d, k, a, z - a, zlib.crc32(ids[a:z].tobytes())] += times
            assert Counter((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in rows) == want
            used = defaultdict(list)
            for r in rows:
                used[r["sequence_id"]].append((r["offset"], r["length"]))
            for spans in used.values():
                end = 0
                for offset, length in sorted(spans):
                    assert offset == end
                    end += length
                assert end <= 1024


def test_run_and_empty(spark, tmp_path):
    table(spark, SF, "documents").limit(0).write.parquet(str(tmp_path / "documents.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
    assert corpus_pipeline.run(spark, SF).count() > 0


def test_odd_rows_through_every_stage(spark, tmp_path):
    """Nulls in any column, empty and very long texts, repeated rows, ids with several texts, extra columns of clashing names."""
    words = lambda k, n=80: " ".join(f"w{(i * 7919 + k * 104729) % 5003}" for i in range(n))
    long = " ".join(f"x{i % 977}y{i % 1013}" for i in range(300_000))
    rows = [(k, words(k), "en", f"src{k % 5}", 1) for k in range(40)]
    rows += [(None, words(50), "en", "src1", 1), (None, words(51), None, None, None), (None, words(50), "en", "src1", 1)]
    rows += [(60, None, None, None, None), (61, "", "en", "src1", 0), (62, " \t\n", "en", "src1", 3), (63, "12 34", "en", "src2", 5), (64, long, "en", "src3", 1), (65, long + " z", "en", "src3", 1)]
    rows += [(3, words(3), "en", "src3", 1), (4, words(70), "en", "src4", 1), (66, "a <|endoftext|> b", "en", "", 1), (67, "one", None, "src9999999999", 1)]
    frame = spark.createDataFrame([(*r, "k", 7, 1.5) for r in rows], "doc_id long, text string, lang string, source string, n_chars long, component string, bands int, rank double")
    frame.write.parquet(str(tmp_path / "documents.parquet"))
    at, counts = spark.read.parquet(str(tmp_path / "documents.parquet")), {}
    for name, stage in corpus_pipeline.STAGES:
        rows_out = stage(spark, at, str(tmp_path))
        at = spark.createDataFrame(rows_out.collect(), rows_out.schema)
        counts[name] = at.count()
        if name == "language_id":
            assert {r["doc_id"] for r in at.collect()} >= {None, 0, 39, 64, 65, 66, 67} and not at.where("doc_id IN (60, 61, 62, 63)").count()
            assert counts[name] == len(rows) - 4
        if name == "ngram_join":
            # The repeated rows of 3 and of the text without an id, and the near copy 65, go; both texts of 4 stay.
            assert counts[name] == len(rows) - 4 - 3 and at.where("doc_id = 4").count() == 2 and at.where("doc_id IS NULL").count() == 2
        if name == "substring_dedup":
            assert counts[name] == len(rows) - 7
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == counts["best_fit"] > 0
