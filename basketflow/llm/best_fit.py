"""Best-fit decreasing packing of documents into token sequences.

Lengths are whole numbers up to the sequence length, so the packing of any number of pieces depends only on how many pieces
there are of each length. Those counts (at most 1024 rows) go to the driver, which runs best-fit decreasing over them: a
segment tree over remaining capacities finds the tightest open bin in logarithmic time, and all pieces of one length that
would go to bins of one capacity are placed at once, exactly as one by one. The plan is a table of ranges: pieces of length
s with ranks lo..hi go to bins from b on, t to a bin. Executors number the pieces of each length without one task per
length, and join the plan. The plan has at most ``capacity**2`` rows, whatever the input.

Defined cases: a null text is empty and still packs its end id; longer documents are cut into full pieces, the first piece
taking the rest; repeated rows are packed each; equal lengths are interchangeable; an empty table gives no rows.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from basketflow.llm import text_arrays as ta
from basketflow.llm.common import bounded_batches, documents, numbered
from basketflow.session import cut

CAPACITY, END_ID = 1024, 2


def tokenizer_path(name: str) -> str:
    from basketflow import _tokenizer_assets

    return _tokenizer_assets.path(name)


@lru_cache(maxsize=2)
def encoder(ranks: str, vocabulary: str):
    """A function from text to the ids that ``tokenizers`` gives for ``vocabulary`` by default.

    tiktoken reads the same vocabulary as ranks several times faster, with the same ids for plain text. A text that holds one
    of the vocabulary's added tokens, or is beyond the faster reader, goes to ``tokenizers`` itself.
    """
    import base64
    import json
    import re

    from basketflow import _tokenizer_assets
    import tiktoken

    with open(ranks, "rb") as f:
        table = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    fast = tiktoken.Encoding("byte_bpe", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=table, special_tokens={})
    with open(vocabulary, encoding="utf-8") as f:
        added = [t["content"] for t in json.load(f).get("added_tokens", ())]
    holds_added = re.compile("|".join(map(re.escape, added))).search if added else lambda text: None

    @lru_cache(maxsize=1)
    def exact():
        from tokenizers import Tokenizer

        return Tokenizer.from_file(vocabulary)

    def encode(text: str) -> list[int]:
        if holds_added(text) is None:
            try:
                return fast.encode_ordinary(text)
            except BaseException as e:  # the regex engine gives up on very long runs, as a panic
                if isinstance(e, (KeyboardInterrupt, SystemExit, MemoryError)):
                    raise
        return exact().encode(text, add_special_tokens=False).ids

    return encode


def cut_points(n: int, capacity: int = CAPACITY) -> list[int]:
    """Where the pieces of a document of n ids start; all but the first are full."""
    return [0] if n <= capacity else ([0] if n % capacity else []) + list(range(n % capacity, n, capacity))


def tokenized(docs: DataFrame, ranks: str | None = None, vocabulary: str | None = None, capacity: int = CAPACITY, keep_ids: bool = False) -> DataFrame:
    """One row per piece: doc_id, piece, start, length, ids_crc32, and the ids themselves (little-endian) if asked for."""
    ranks, vocabulary = ranks or tokenizer_path("byte_bpe_50k.tiktoken"), vocabulary or tokenizer_path("byte_bpe_50k.json")
    schema = pa.schema([("doc_id", pa.int64()), ("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), *([("ids", pa.binary())] if keep_ids else [])])

    def run(batches):
        encode = encoder(ranks, vocabulary)
        for b in ta.pieces(batches, 1):
            out = [[] for _ in schema]
            for doc, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                ids = np.array([*encode(text or ""), END_ID], dtype="<u4")
                starts = cut_points(len(ids), capacity)
                for k, (a, z) in enumerate(zip(starts, [*starts[1:], len(ids)], strict=True)):
                    raw = ids[a:z].tobytes()
                    for column, v in zip(out, (doc, k, a, z - a, zlib.crc32(raw), raw), strict=False):
                        column.append(v)
            yield pa.RecordBatch.from_arrays([pa.array(v, f.type) for v, f in zip(out, schema, strict=True)], schema=schema)

    ddl = "doc_id long, piece int, start long, length long, ids_crc32 long" + ", ids binary" * keep_ids
    return bounded_batches(documents(docs).select("doc_id", "text")).mapInArrow(run, ddl)


class CapacityTree:
    """Open bins by remaining capacity: runs of bin numbers at the leaves, counts above, the tightest fit in log time."""

    def __init__(self, capacity: int):
        self.width = 1 << capacity.bit_length()
        self.count = [0] * (2 * self.width)
        self.runs: list[list[tuple[int, int]]] = [[] for _ in range(self.width)]

    def _add(self, at: int, n: int) -> None:
        at += self.width
        while at:
            self.count[at] += n
            at >>= 1

    def push(self, left: int, first: int, n: int) -> None:
        if n and left:
            self.runs[left].append((first, n))
            self._add(left, n)

    def pop(self, left: int) -> tuple[int, int]:
        first, n = self.runs[left].pop()
        self._add(left, -n)
        return first, n

    def tightest(self, least: int) -> int | None:
        """The smallest capacity of an open bin that is ``least`` or more."""
        at = least + self.width
        if self.count[at]:
            return least
        while at > 1:
            if not at & 1 and self.count[at + 1]:
                at += 1
                break
            at >>= 1
        else:
            return None
        while at < self.width:
            at = 2 * at if self.count[2 * at] else 2 * at + 1
        return at - self.width


def plan(counts: dict[int, int], capacity: int = CAPACITY) -> Iterator[tuple[int, int, int, int, int, int]]:
    """Best-fit decreasing: (length, first rank, rank after the last, first bin, pieces to a bin, offset in the bin)."""
    tree, bins = CapacityTree(capacity), 0
    for size in sorted(counts, reverse=True):
        left, rank = counts[size], 0
        while left:
            room = tree.tightest(size)
            if room is None:
                room, first, there = capacity, bins, -(-left // (capacity // size))
                bins += there
            else:
                first, there = tree.pop(room)
            each = room // size
            full = min(there, left // each)
            if full:
                yield size, rank, rank + full * each, first, each, capacity - room
                tree.push(room - each * size, first, full)
                rank, left = rank + full * each, left - full * each
            used = full
            if left and full < there:
                yield size, rank, rank + left, first + full, left, capacity - room
                tree.push(room - left * size, first + full, 1)
                used, rank, left = full + 1, rank + left, 0
            tree.push(room, first + used, there - used)


def pack(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """``pieces`` (with ``length``, doc_id, piece, ids_crc32; the same at every read) with sequence_id and offset."""
    counts = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}  # at most `capacity` rows
    ranges = pieces.sparkSession.createDataFrame(list(plan(counts, capacity)) or [(0, 0, 0, 0, 1, 0)], "length long, lo long, hi long, first long, each long, base long")
    ranked = numbered(pieces, ["length"], ["doc_id", "piece", "ids_crc32"], "rank", rows=sum(counts.values()))
    at = F.col("rank") - F.col("lo")
    joined = ranked.join(F.broadcast(ranges), (ranked["length"] == ranges["length"]) & (F.col("rank") >= F.col("lo")) & (F.col("rank") < F.col("hi"))).drop(ranges["length"])
    return joined.select(*[ranked[c] for c in pieces.columns], (F.col("first") + F.floor(at / F.col("each"))).cast("long").alias("sequence_id"), (F.col("base") + at % F.col("each") * F.col("length")).cast("long").alias("offset"))


def sequences(packed: DataFrame) -> DataFrame:
    """(sequence_id, ids as little-endian binary) of packed pieces that kept their ids."""
    parts = F.sort_array(F.collect_list(F.struct("offset", "ids")))
    return packed.groupBy("sequence_id").agg(parts.alias("parts")).select("sequence_id", F.aggregate("parts", F.lit(b""), lambda a, p: F.concat(a, p["ids"])).alias("ids"))


def op4(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return pack(cut(tokenized(docs)))
