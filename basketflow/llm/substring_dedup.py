"""Substring dedup: windows of 50 words that also start in a document with a smaller id, found through FM-indexes.

1. Documents with the same words are one class; its smallest id stands for it (a window of any other copy also starts there).
2. Each window of 50 words has an anchor, the least 16-word hash in it. Neighbouring windows with the same anchor are a
   segment. Equal windows have equal anchors, so only segments whose anchor occurs in two classes or more can repeat.
3. Equal segments become one row with the smallest id. Segments are dealt to shards by their anchor, so all occurrences of a
   window meet in one shard. Each shard builds a compressed FM-index of its segments, streams them through it from right to
   left, and reads from the range of suffixes of each 50-word match the smallest document in which that window starts.
4. Documents get the verdicts on their segments and drop the words under windows that start in a smaller document.

A shard holds about ``SHARD_WORDS`` words. An anchor with more is split: its segments are cut into single windows, and equal
windows, now one row each, are dealt by their own hash. Nothing is capped and every window is judged on the whole input.

Words and windows are compared by 64-bit hashes of whole words; classes and segments by two of them.
Defined cases: a null text has no words; texts under 50 words lose nothing; of rows that share a doc_id none is smaller;
a row without an id loses nothing, and no other row loses words to it; repeated rows give one result each; an empty table gives no rows; columns beyond the five of ``documents`` are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from basketflow.llm import text_arrays as ta
from basketflow.llm.common import DOC_COLUMNS, bounded_batches, documents
from basketflow.llm.fm_index import FMIndex
from basketflow.session import cut

WINDOW, GRAM, SHARD_WORDS = 50, 16, 250_000
_SALT = np.uint64(0xA5A5A5A55A5A5A5A)


def _i64(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)


class Texts:
    """The words of a slice of texts, their hashes and the keys of whole texts."""

    def __init__(self, column: pa.Array):
        self.raw, self.off = ta.flat(column)
        self.starts, self.ends, self.first = ta.words(self.raw, self.off)
        self.words = ta.hashes(self.raw, self.starts, self.ends)
        self.count = np.diff(self.first)
        self.key_hi, self.key_lo = self.keys(self.first[:-1], self.first[1:])

    def keys(self, a: np.ndarray, z: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Two hashes of the word sequences a..z."""
        out = []
        for words in (self.words, ta.mix(self.words ^ _SALT)):
            out.append(_i64(ta.mix(ta.sequence_hashes(words, ta._STEP, a, z) + (z - a).astype(np.uint64) * ta._BASE)))
        return out[0], out[1]

    def segments(self, window: int = WINDOW, gram: int = GRAM):
        """(text, first window, windows, anchor hash) of each run of windows with the same anchor; windows are word numbers."""
        n = len(self.words)
        none = np.zeros(0, dtype=np.int64)
        if n < window:
            return none, none, none, none
        grams = ta.rolling(self.words, gram)
        place = np.uint64((1 << 30) - 1)
        if len(grams) > int(place):
            raise ValueError("a slice holds more words than places can name")
        packed = (ta.mix(grams ^ _SALT) & ~place) | np.arange(len(grams), dtype=np.uint64)
        at = (ta.sliding_min(packed, window - gram + 1) & place).astype(np.int64)
        text = ta.owners(self.first)[: len(at)]
        inside = np.arange(len(at)) + window <= self.first[1:][text]
        good = np.flatnonzero(inside)
        if not len(good):
            return none, none, none, none
        new = np.ones(len(good), dtype=bool)
        new[1:] = (np.diff(at[good]) != 0) | (np.diff(text[good]) != 0)
        begin = np.flatnonzero(new)
        return text[good[begin]], good[begin], np.diff(np.append(begin, len(good))), _i64(grams[at[good[begin]]])


def described(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """doc_id, key_hi, key_lo, n_words and the distinct anchors of each text."""

    def run(batches):
        for b in ta.pieces(batches, 1):
            t = Texts(b.column(1))
            text, _, _, anchor = t.segments(window)
            rows = np.unique(np.stack([text, anchor], 1), axis=0) if len(text) else np.zeros((0, 2), dtype=np.int64)
            offsets = np.searchsorted(rows[:, 0], np.arange(b.num_rows + 1)).astype(np.int32)
            lists = pa.ListArray.from_arrays(pa.array(offsets), pa.array(rows[:, 1]))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(t.key_hi), pa.array(t.key_lo), pa.array(t.count.astype(np.int64)), lists], ["doc_id", "key_hi", "key_lo", "n_words", "anchors"])

    return bounded_batches(docs.select("doc_id", "text")).mapInArrow(run, "doc_id long, key_hi long, key_lo long, n_words long, anchors array<long>")


def repeated_segments(docs: DataFrame, wanted: DataFrame, window: int = WINDOW) -> DataFrame:
    """Segments of the documents in ``wanted`` (doc_id, key_hi, key_lo, anchors) whose anchor is wanted there, with their words."""
    rows = docs.select("doc_id", "text").join(wanted, "doc_id").select("doc_id", "text", "key_hi", "key_lo", "anchors")
    names = ["seg_hi", "seg_lo", "anchor", "doc_id", "key_lo", "first", "n_windows", "words"]

    def run(batches):
        for b in ta.pieces(batches, 1):
            t = Texts(b.column(1))
            text, first, n, anchor = t.segments(window)
            same = (b.column(2).to_numpy() == t.key_hi) & (b.column(3).to_numpy() == t.key_lo)
            lists = b.column(4)
            at, values = lists.offsets.to_numpy(), lists.values.to_numpy()
            have = np.repeat(np.arange(b.num_rows), np.diff(at)), values[at[0] : at[-1]]
            asked = np.zeros(len(text), dtype=bool)
            if len(text) and len(have[0]):
                wants = np.unique(np.stack(have, 1), axis=0)
                mine = np.stack([text, anchor], 1)
                every, code = np.unique(np.concatenate([wants, mine]), axis=0, return_inverse=True)
                mark = np.zeros(len(every), dtype=bool)
                mark[code[: len(wants)]] = True
                asked = mark[code[len(wants) :]] & same[text]
            text, first, n, anchor = text[asked], first[asked], n[asked], anchor[asked]
            last = first + n + window - 1
            hi, lo = t.keys(first, last)
            raw = t.raw.tobytes()
            words = [raw[a:z] for a, z in zip(t.starts[first], t.ends[last - 1], strict=True)] if len(first) else []
            yield pa.RecordBatch.from_arrays([pa.array(hi), pa.array(lo), pa.array(anchor), b.column(0).take(pa.array(text)), pa.array(t.key_lo[text]), pa.array(first - t.first[text]), pa.array(n), pa.array(words, pa.binary())], names)

    return bounded_batches(rows).mapInArrow(run, "seg_hi long, seg_lo long, anchor long, doc_id long, key_lo long, first long, n_windows long, words binary")


def single_windows(segments: DataFrame, window: int = WINDOW) -> DataFrame:
    """The windows of hot segments as segments of their own: win_hi, win_lo, the segment, its window's number, doc_id, words."""
    names = ["win_hi", "win_lo", "seg_hi", "seg_lo", "k", "doc_id", "words"]

    def run(batches):
        for b in ta.pieces(batches, 3):
            t = Texts(b.column(3).cast(pa.large_binary()).cast(pa.large_string()))
            n = t.count - window + 1
            of = np.repeat(np.arange(b.num_rows), n)
            k = np.arange(len(of)) - np.repeat(np.cumsum(n) - n, n)
            first = t.first[of] + k
            hi, lo = t.keys(first, first + window)
            raw = t.raw.tobytes()
            words = [raw[a:z] for a, z in zip(t.starts[first], t.ends[first + window - 1], strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(hi), pa.array(lo), b.column(0).take(pa.array(of)), b.column(1).take(pa.array(of)), pa.array(k), b.column(2).take(pa.array(of)), pa.array(words, pa.binary())], names)

    return segments.select("seg_hi", "seg_lo", "doc_id", "words").mapInArrow(run, "win_hi long, win_lo long, seg_hi long, seg_lo long, k long, doc_id long, words binary")


def smallest_starts(texts: pa.Array, docs: np.ndarray, window: int = WINDOW) -> list[np.ndarray]:
    """For each text, for each of its windows, the smallest document that holds the window, by an FM-index of all the texts."""
    t = Texts(texts)
    _, dense = np.unique(t.words, return_inverse=True)
    n, total = len(texts), len(dense) + len(texts)
    symbols, doc_of = np.zeros(total, dtype=np.int64), np.zeros(total, dtype=np.int64)
    owner = ta.owners(t.first)
    place = np.arange(len(dense)) + owner  # one separator after each text before
    symbols[place] = dense + 1
    doc_of[place] = docs[owner]
    ends = t.first[1:] + np.arange(n)
    doc_of[ends] = np.iinfo(np.int64).max
    index = FMIndex(symbols, window + 1)
    of, begin = index.classes(window)
    least = np.minimum.reduceat(doc_of[index.suffixes], begin[:-1])
    out = np.full(total, np.iinfo(np.int64).max)
    for _, at, length, left, _ in index.matching(symbols, ends - t.count, ends, window):
        whole = length == window
        out[at[whole]] = least[of[left[whole]]]
    return [out[e - c : e - window + 1] for e, c in zip(ends, t.count, strict=True)]


def _search(shards: DataFrame, window: int) -> DataFrame:
    """(hi, lo, starts) of each segment (task, hi, lo, doc_id, words): the smallest document of each of its windows."""

    def run(table: pa.Table) -> pa.Table:
        texts = table.column("words").combine_chunks().cast(pa.large_binary()).cast(pa.large_string())
        got = smallest_starts(texts, table.column("doc_id").to_numpy(), window)
        ta.give_back()
        offsets = np.concatenate([[0], np.cumsum([len(g) for g in got])]).astype(np.int32)
        lists = pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate([*got, np.zeros(0, dtype=np.int64)])))
        return pa.table({"hi": table.column("hi"), "lo": table.column("lo"), "starts": lists})

    return shards.groupBy("task").applyInArrow(run, "hi long, lo long, starts array<long>")


def verdicts(segments: DataFrame, window: int = WINDOW, shard_words: int = SHARD_WORDS) -> DataFrame:
    """(seg_hi, seg_lo, starts) of distinct segments (seg_hi, seg_lo, anchor, doc_id, n_words, words)."""
    by_anchor = segments.groupBy("anchor").agg(F.sum("n_words").alias("w"))
    hot = cut(by_anchor.where(F.col("w") > shard_words).select("anchor"))
    total = segments.agg(F.sum("n_words")).first()[0] or 0
    tasks = max(1, -(-total // shard_words))
    cold = segments.join(hot, "anchor", "left_anti").select(F.pmod(F.xxhash64("anchor"), F.lit(tasks)).alias("task"), F.col("seg_hi").alias("hi"), F.col("seg_lo").alias("lo"), "doc_id", "words")
    done = _search(cold, window).select(F.col("hi").alias("seg_hi"), F.col("lo").alias("seg_lo"), "starts")
    if hot.limit(1).count() == 0:
        return done
    single = cut(single_windows(segments.join(hot, "anchor", "left_semi"), window))
    distinct = cut(single.groupBy("win_hi", "win_lo").agg(F.min("doc_id").alias("doc_id"), F.first("words").alias("words")))
    tasks = max(1, -(-distinct.count() * window // shard_words))
    found = _search(distinct.select(F.pmod(F.xxhash64("win_hi", "win_lo"), F.lit(tasks)).alias("task"), F.col("win_hi").alias("hi"), F.col("win_lo").alias("lo"), "doc_id", "words"), window)
    back = single.select("win_hi", "win_lo", "seg_hi", "seg_lo", "k").join(found.select(F.col("hi").alias("win_hi"), F.col("lo").alias("win_lo"), F.element_at("starts", 1).alias("least")), ["win_hi", "win_lo"])
    lists = back.groupBy("seg_hi", "seg_lo").agg(F.sort_array(F.collect_list(F.struct("k", "least"))).alias("s")).select("seg_hi", "seg_lo", F.transform("s", lambda x: x["least"]).alias("starts"))
    return done.unionByName(lists)


def repeated(docs: DataFrame, window: int = WINDOW, shard_words: int = SHARD_WORDS) -> DataFrame:
    """One row for each distinct (doc_id, word sequence): doc_id, key_hi, key_lo, copy (of a smaller document) and spans.

    ``spans``: [first word of the segment, its windows' smallest documents] of segments with a window to remove.
    """
    rows = cut(described(docs, window))
    classes = rows.groupBy("key_hi", "key_lo").agg(F.min("doc_id").alias("doc_id"), F.first("anchors").alias("anchors"))
    anchors = cut(classes.select("doc_id", "key_hi", "key_lo", F.explode("anchors").alias("anchor")))
    twice = anchors.groupBy("anchor").agg(F.count(F.lit(1)).alias("n"), F.min("doc_id").alias("a"), F.max("doc_id").alias("b")).where("n > 1 AND a < b").select("anchor")
    wanted = anchors.join(twice, "anchor").groupBy("doc_id", "key_hi", "key_lo").agg(F.collect_list("anchor").alias("anchors"))
    found = cut(repeated_segments(docs, wanted, window))
    distinct = cut(found.groupBy("seg_hi", "seg_lo").agg(F.first("anchor").alias("anchor"), F.min("doc_id").alias("doc_id"), F.first(F.col("n_windows") + (window - 1)).alias("n_words"), F.first("words").alias("words")))
    judged = verdicts(distinct, window, shard_words)
    smaller = found.select("seg_hi", "seg_lo", "doc_id", "key_lo", "first").join(judged, ["seg_hi", "seg_lo"]).where(F.array_min("starts") < F.col("doc_id"))
    spans = smaller.groupBy("doc_id", "key_lo").agg(F.collect_list(F.struct("first", F.transform("starts", lambda s: s < F.col("doc_id")).alias("covered"))).alias("spans"))
    own = rows.select("doc_id", "key_hi", "key_lo").distinct().join(classes.select("key_hi", "key_lo", F.col("doc_id").alias("least")), ["key_hi", "key_lo"])
    return own.join(spans, ["doc_id", "key_lo"], "left").select("doc_id", "key_hi", "key_lo", (F.col("least") < F.col("doc_id")).alias("copy"), F.when(F.col("least") == F.col("doc_id"), F.col("spans")).alias("spans"))


def kept_words(text: str | None, copy: bool, spans: list[dict] | None, window: int = WINDOW) -> tuple[list[bytes], int, np.ndarray]:
    """(words that stay, words there were, which stay)."""
    words = (text or "").encode().split()  # bytes split at the six white-space bytes of the contract
    gone = np.zeros(len(words) + 1, dtype=np.int64)
    if copy and len(words) >= window:
        gone[0], gone[-1] = 1, -1
    for s in spans or ():
        at = s["first"] + np.flatnonzero(np.asarray(s["covered"], dtype=bool))
        np.add.at(gone, at, 1)
        np.add.at(gone, at + window, -1)
    stays = np.cumsum(gone)[:-1] == 0
    return (words if stays.all() else [w for w, s in zip(words, stays, strict=True) if s]), len(words), stays


def _joined(docs: DataFrame, window: int, shard_words: int, columns: list[str], make, schema: str) -> DataFrame:
    d = cut_columns = documents(docs).select(*columns)
    marked = repeated(documents(docs), window, shard_words)
    both = cut_columns.join(marked, "doc_id", "left").select(*[d[c] for c in columns], "key_hi", "key_lo", "copy", "spans")
    text, n = columns.index("text"), len(columns)

    def run(batches):
        for b in ta.pieces(batches, text):
            t = Texts(b.column(text))
            hi, lo = b.column(n).to_pylist(), b.column(n + 1).to_pylist()
            mine = [h is None or (h == a and x == c) for h, x, a, c in zip(hi, lo, t.key_hi.tolist(), t.key_lo.tolist(), strict=True)]
            b = b.filter(pa.array(mine, pa.bool_()))
            spans = b.column(n + 3).to_pylist()
            got = [kept_words(x, bool(c), s, window) for x, c, s in zip(b.column(text).to_pylist(), b.column(n + 2).to_pylist(), spans, strict=True)]
            yield make(b, got)

    return bounded_batches(both).mapInArrow(run, schema)


def removed(docs: DataFrame, window: int = WINDOW, shard_words: int = SHARD_WORDS) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 of every row."""

    def make(b, got):
        digests = [hashlib.sha256(b" ".join(w)).hexdigest() for w, _, _ in got]
        return pa.RecordBatch.from_arrays([b.column(0), pa.array([n for _, n, _ in got], pa.int64()), pa.array([n - len(w) for w, n, _ in got], pa.int64()), pa.array(digests, pa.string())], ["doc_id", "n_words", "n_removed", "kept_sha256"])

    return _joined(docs, window, shard_words, ["doc_id", "text"], make, "doc_id long, n_words long, n_removed long, kept_sha256 string")


def without_repeats(docs: DataFrame, window: int = WINDOW, shard_words: int = SHARD_WORDS) -> DataFrame:
    """``documents`` with the kept words as text; untouched texts stay as they are, and texts of which nothing stays go."""
    columns = list(DOC_COLUMNS)

    def make(b, got):
        texts = [old if len(w) == n else b" ".join(w).decode() for (w, n, _), old in zip(got, b.column(1).to_pylist(), strict=True)]
        new = b.set_column(1, "text", pa.array(texts, pa.string()))
        chars = [c if len(w) == n else len(t) for (w, n, _), t, c in zip(got, texts, b.column(4).to_pylist(), strict=True)]
        new = new.set_column(4, "n_chars", pa.array(chars, pa.int64())).select(columns)
        return new.filter(pa.array([bool(w) or not n for w, n, _ in got], pa.bool_()))

    return _joined(docs, window, shard_words, columns, make, "doc_id long, text string, lang string, source string, n_chars long")
