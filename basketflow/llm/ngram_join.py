"""Similarity self-join of documents on word 5-grams (Jaccard 0.8 or more) by MinHash banding.

1. Each whole text becomes its set of 5-gram hashes (a text of one to four words: one gram of all of them) and a MinHash
   signature. Documents with equal sets are one class, which its smallest id stands for.
2. Signatures are cut into bands; the numbers of bands and rows are the cheapest that reach the target recall at the
   threshold. Classes that share a band hash are tied to the smallest of them, and tied classes form components: every pair
   that shares a band is inside one.
3. The classes' full 5-gram sets go to the tasks of their component. A task takes the pairs that share a band hash and
   verifies them on the full sets: pair by pair where few, as a product of incidence matrices where many. Large components
   are cut into block pairs. Links are counted where they are found; what leaves a task is a count for each class and a
   forest over the links, never the pairs of a group.

Defined cases: texts without words (or null) link with nothing and are their own class; repeated rows are copies of each
other, and a doc_id's rows with different texts are classes by their texts; rows without a doc_id take part by their texts, come
after every id where the smallest stands for a group, and give a null class_id where no row of the group has an id; an empty
table gives no rows; columns beyond the five of ``documents`` are ignored. Sets are compared by 64-bit hashes, classes by two of them.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from basketflow.llm import blocks
from basketflow.llm import text_arrays as ta
from basketflow.llm.common import DOC_COLUMNS, bounded_batches, components, documents
from basketflow.session import cut

GRAM, THRESHOLD, RECALL = 5, 0.8, 0.9999
#: What pairs that are verified in vain cost beside the hashes of a signature, if all pairs under the threshold came to it.
IN_VAIN = 2500
#: 5-gram hashes in a block of a component.
BLOCK_GRAMS = 600_000
#: What a text counts in a block besides its 5-grams; it bounds the texts of a block.
PER_TEXT = 400


def bands_for(threshold: float, recall: float, most_rows: int = 16) -> tuple[int, int]:
    """(bands, rows): the cheapest banding with the recall at the threshold.

    More rows need more bands and so more hashes; fewer rows let more pairs under the threshold share a band, which are then
    verified in vain. Their share is taken over all similarities under the threshold alike.
    """
    below = (np.arange(1000) + 0.5) / 1000 * threshold

    def plan(rows: int) -> tuple[float, int, int]:
        bands = max(1, int(np.ceil(np.log(1 - recall) / np.log1p(-(threshold**rows)))))
        in_vain = float((1 - (1 - below**rows) ** bands).mean()) * threshold
        return bands * rows + IN_VAIN * in_vain, bands, rows

    return min(plan(rows) for rows in range(1, most_rows + 1))[1:]


class Grams:
    """Distinct 5-gram hashes of a slice of texts, sorted inside each text."""

    def __init__(self, column: pa.Array, gram: int = GRAM):
        raw, off = ta.flat(column)
        starts, ends, first = ta.words(raw, off)
        words = ta.hashes(raw, starts, ends)
        count = np.diff(first)
        rolled = ta.rolling(words, gram)
        owner = ta.owners(first)
        inside = np.arange(len(rolled)) + gram <= first[1:][owner[: len(rolled)]]
        short = np.flatnonzero((count > 0) & (count < gram))
        few = np.array([np.bitwise_xor.reduce(ta.mix(words[first[i] : first[i + 1]] + np.arange(count[i], dtype=np.uint64) * ta._STEP)) for i in short], dtype=np.uint64)
        text = np.concatenate([owner[: len(rolled)][inside], short])
        value = np.concatenate([rolled[inside], few])
        order = np.lexsort((value, text))
        text, value = text[order], value[order]
        new = np.ones(len(text), dtype=bool)
        new[1:] = (text[1:] != text[:-1]) | (value[1:] != value[:-1])
        self.text, self.value = text[new], value[new]
        self.at = np.searchsorted(self.text, np.arange(len(count) + 1))
        self.size = np.diff(self.at)

    def keys(self) -> tuple[np.ndarray, np.ndarray]:
        """Two order-free hashes of each set."""
        out = []
        for salt in (0x1234567, 0x7654321):
            total = np.zeros(len(self.value) + 1, dtype=np.uint64)
            np.cumsum(ta.mix(self.value ^ np.uint64(salt)), out=total[1:])
            out.append(ta.mix(total[self.at[1:]] - total[self.at[:-1]] + self.size.astype(np.uint64)).view(np.int64))
        return out[0], out[1]

    def bands(self, bands: int, rows: int, seed: int = 11) -> np.ndarray:
        """(texts, bands) hashes; rows of empty sets are meaningless."""
        rng = np.random.default_rng(seed)
        flip, odd = rng.integers(0, 1 << 32, (2, bands * rows), dtype=np.uint64).astype(np.uint32)
        odd |= np.uint32(1)
        low = (self.value >> np.uint64(32)).astype(np.uint32)
        full = np.flatnonzero(self.size)
        out = np.zeros((len(self.size), bands), dtype=np.uint64)
        if not len(full):
            return out.view(np.int64)
        begin = self.at[full]
        for band in range(bands):
            h = np.full(len(full), band + 1, dtype=np.uint64)
            for k in range(band * rows, (band + 1) * rows):
                x = (low ^ flip[k]) * odd[k]
                x ^= x >> np.uint32(15)
                h = ta.mix(h ^ np.minimum.reduceat(x * np.uint32(0x2C1B3C6D), begin)) + np.uint64(k)
            out[full, band] = h
        return out.view(np.int64)


def _lists(x: np.ndarray) -> pa.ListArray:
    return pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1, dtype=np.int32) * x.shape[1]), pa.array(x.ravel()))


def signed(docs: DataFrame, bands: int, rows: int) -> DataFrame:
    """doc_id, key_hi, key_lo, n_grams and the band hashes of every text."""

    def run(batches):
        for b in ta.pieces(batches, 1):
            g = Grams(b.column(1))
            hi, lo = g.keys()
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(hi), pa.array(lo), pa.array(g.size.astype(np.int64)), _lists(g.bands(bands, rows))], ["doc_id", "key_hi", "key_lo", "n_grams", "bands"])

    return bounded_batches(docs.select("doc_id", "text")).mapInArrow(run, "doc_id long, key_hi long, key_lo long, n_grams long, bands array<long>")


def with_keys(rows: DataFrame) -> DataFrame:
    """``rows`` (doc_id, text and more) with key_hi, key_lo and n_grams of each text."""
    schema = ", ".join([*[f"{f.name} {f.dataType.simpleString()}" for f in rows.schema], "key_hi long, key_lo long, n_grams long"])

    def run(batches):
        for b in ta.pieces(batches, 1):
            g = Grams(b.column(1))
            hi, lo = g.keys()
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(hi), pa.array(lo), pa.array(g.size.astype(np.int64))], [*b.schema.names, "key_hi", "key_lo", "n_grams"])

    return bounded_batches(rows).mapInArrow(run, schema)


def gram_sets(docs: DataFrame, members: DataFrame) -> DataFrame:
    """``members`` (doc_id, key_hi, key_lo and more) with the 5-gram set of each, once, as packed bytes."""
    rows = docs.select("doc_id", "text").join(members, "doc_id").select("doc_id", "text", *[c for c in members.columns if c != "doc_id"])
    # Classes of which no row has an id are found by their texts: a join on nulls would meet every class with every text.
    nameless = with_keys(docs.where("doc_id IS NULL").select("doc_id", "text")).drop("n_grams").dropDuplicates(["key_hi", "key_lo"])
    rows = rows.unionByName(nameless.join(members.where("doc_id IS NULL").drop("doc_id"), ["key_hi", "key_lo"]))
    more = [c for c in members.columns if c not in ("doc_id", "key_hi", "key_lo")]
    kinds = {f.name: f.dataType.simpleString() for f in members.schema}

    def run(batches):
        for b in ta.pieces(batches, 1):
            g = Grams(b.column(1))
            hi, lo = g.keys()
            mine = pa.array((b.column("key_hi").to_numpy() == hi) & (b.column("key_lo").to_numpy() == lo))
            packed = pa.array([g.value[a:z].tobytes() for a, z in zip(g.at[:-1], g.at[1:], strict=True)], pa.binary())
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), *[b.column(c) for c in more], packed], ["doc_id", *more, "grams"]).filter(mine)

    return bounded_batches(rows).mapInArrow(run, ", ".join(["doc_id long", *[f"{c} {kinds[c]}" for c in more], "grams binary"]))


def linked(sets: list[np.ndarray], pairs_a: np.ndarray, pairs_b: np.ndarray, threshold: float) -> np.ndarray:
    """Which pairs have a Jaccard index of ``threshold`` or more, on full sets."""
    size = np.array([len(s) for s in sets], dtype=np.int64)
    small, large = np.minimum(size[pairs_a], size[pairs_b]), np.maximum(size[pairs_a], size[pairs_b])
    possible = np.flatnonzero(small >= threshold * large - 1e-9)
    ok = np.zeros(len(pairs_a), dtype=bool)
    a, b = pairs_a[possible], pairs_b[possible]
    if len(possible) <= 4 * len(sets):
        both = np.array([len(np.intersect1d(sets[x], sets[y], assume_unique=True)) for x, y in zip(a, b, strict=True)], dtype=np.int64)
    else:
        used = np.unique(np.concatenate([a, b]))
        where = np.zeros(len(sets), dtype=np.int64)
        where[used] = np.arange(len(used))
        owner = np.repeat(np.arange(len(used)), size[used])
        _, column, times = np.unique(np.concatenate([sets[u] for u in used]), return_inverse=True, return_counts=True)
        shared = times[column] > 1
        owner, column = owner[shared], column[shared]
        order = np.argsort(column, kind="stable")
        owner, column = owner[order], column[order]
        common = np.zeros((len(used), len(used)), dtype=np.float32)
        at = 0
        while at < len(column):  # some thousands of columns at a time
            z = int(np.searchsorted(column, column[at] + 4096))
            m = np.zeros((len(used), 4096), dtype=np.float32)
            m[owner[at:z], column[at:z] - column[at]] = 1
            common += m @ m.T
            at = z
        both = common[where[a], where[b]].astype(np.int64)
    union = size[a] + size[b] - both
    ok[possible] = both >= threshold * union - 1e-9
    return ok


def _block(doc: np.ndarray, own: np.ndarray, weight: np.ndarray, bands: np.ndarray, grams: list, i: int, j: int, threshold: float):
    """(links, linked classes by member, forest) of one block pair; a pair of one block counts only where i == j."""
    n = len(doc)
    sets = [np.frombuffer(g, dtype=np.uint64) for g in grams]
    links, near = np.zeros(n, dtype=np.int64), np.zeros(n, dtype=np.int64)
    edges = []
    step = max(1, 500_000 // max(n, 1))
    for lo in range(0, n, step):
        rows = np.arange(lo, min(n, lo + step))
        meet = np.zeros((len(rows), n), dtype=bool)
        for k in range(bands.shape[1]):
            meet |= bands[rows, k][:, None] == bands[None, :, k]
        meet &= rows[:, None] < np.arange(n)[None, :]
        if i != j:
            meet &= own[rows][:, None] != own[None, :]
        a, b = np.nonzero(meet)
        a = rows[a]
        ok = linked(sets, a, b, threshold)
        a, b = a[ok], b[ok]
        np.add.at(links, a, weight[b])
        np.add.at(links, b, weight[a])
        near += np.bincount(a, minlength=n) + np.bincount(b, minlength=n)
        edges.append((a, b))
    a, b = (np.concatenate([e[k] for e in edges]) for k in (0, 1)) if edges else (np.zeros(0, int), np.zeros(0, int))
    return links, near, blocks.roots(n, a, b)


def verified(members: DataFrame, threshold: float) -> DataFrame:
    """doc_id, root, links, near: for each class and task, the smallest class that it is linked to there and counts of links."""
    schema = pa.schema([("doc_id", pa.int64()), ("root", pa.int64()), ("links", pa.int64()), ("near", pa.int64())])

    def run(table: pa.Table) -> pa.Table:
        doc, own, weight = (table.column(c).to_numpy() for c in ("doc_id", "own", "copies"))
        flat = table.column("bands").combine_chunks().flatten().to_numpy()
        bands = flat.reshape(len(doc), -1)
        grams = table.column("grams").to_pylist()
        out = [np.zeros(0, dtype=np.int64)] * 4
        parts = [out]
        for at in blocks.groups(table.column("component").to_numpy(), table.column("i").to_numpy(), table.column("j").to_numpy()):
            at = at[np.argsort(doc[at], kind="stable")]
            i, j = (int(table.column(c)[int(at[0])].as_py()) for c in "ij")
            links, near, root = _block(doc[at], own[at], weight[at], bands[at], [grams[k] for k in at], i, j, threshold)
            some = near > 0
            parts.append([doc[at][some], doc[at][root[some]], links[some], near[some]])
        ta.give_back()
        return pa.Table.from_arrays([pa.array(np.concatenate(c)) for c in zip(*parts, strict=True)], schema=schema)

    return members.groupBy("task").applyInArrow(run, "doc_id long, root long, links long, near long")


def _grouped(d: DataFrame, threshold: float, recall: float, block_grams: int) -> tuple[DataFrame, DataFrame]:
    """The keys of every row, and for each class its group and what ``join`` says of it."""
    bands, rows = bands_for(threshold, recall)
    every = cut(signed(d, bands, rows))
    full = every.where("n_grams > 0")
    classes = cut(full.groupBy("key_hi", "key_lo").agg(F.min("doc_id").alias("doc_id"), F.count(F.lit(1)).alias("copies"), F.first("bands").alias("bands"), F.first("n_grams").alias("n_grams")))
    # Classes are told apart by their key: two texts may have rows of one doc_id.
    node = F.xxhash64("key_hi", "key_lo")
    keyed = classes.withColumn("node", node)
    hashes = keyed.select("node", F.explode("bands").alias("h"))
    buckets = hashes.groupBy("h").agg(F.min("node").alias("low"), F.count(F.lit(1)).alias("n")).where("n > 1").select("h", "low")
    # A class is tied to the least of its buckets' first classes, and that one to the first class of each other bucket.
    firsts = hashes.join(buckets, "h").groupBy("node").agg(F.array_sort(F.collect_set("low")).alias("lows"))
    seconds = firsts.select(F.element_at("lows", 1).alias("a"), F.explode("lows").alias("b")).distinct()
    ties = firsts.select(F.col("node").alias("a"), F.element_at("lows", 1).alias("b")).unionByName(seconds).where("a <> b")
    parts = components(ties)
    members = keyed.join(parts, "node").select("doc_id", "key_hi", "key_lo", "node", "component", "copies", "n_grams", "bands")
    sets = gram_sets(d, members)
    if every.groupBy("doc_id", "key_hi", "key_lo").count().where("count > 1").limit(1).count():
        sets = sets.dropDuplicates(["node"])
    weighed = cut(sets.select(F.col("node").alias("doc_id"), "component", "copies", "bands", "grams", (F.col("n_grams") + PER_TEXT).alias("weight")))
    found = cut(verified(blocks.dealt(weighed, "component", "doc_id", block_grams, "weight"), threshold))
    counts = found.groupBy(F.col("doc_id").alias("node")).agg(F.sum("links").alias("links"), F.sum("near").alias("near"))
    groups = components(found.select(F.col("doc_id").alias("a"), F.col("root").alias("b")))
    joined = keyed.select("node", "key_hi", "key_lo", "doc_id", "copies").join(counts, "node", "left").join(groups, "node", "left")
    joined = cut(joined.withColumn("component", F.coalesce("component", "node")))
    least = joined.groupBy("component").agg(F.min("doc_id").alias("class_id"))
    named = joined.join(least, "component").select("component", "node", "key_hi", "key_lo", F.col("doc_id").alias("copy_of"), "class_id", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("near", F.lit(0)).alias("n_linked_texts"))
    return every, named


def join(docs: DataFrame, threshold: float = THRESHOLD, recall: float = RECALL, block_grams: int = BLOCK_GRAMS) -> DataFrame:
    """One row for each row of ``docs``: doc_id, class_id (smallest id of the linked group), copy_of (smallest id with the
    same set), n_links (other documents linked directly) and n_linked_texts (different texts among them)."""
    every, named = _grouped(documents(docs), threshold, recall, block_grams)
    rest = every.where("n_grams = 0").select("doc_id", F.col("doc_id").alias("class_id"), F.col("doc_id").alias("copy_of"), F.lit(0).cast("long").alias("n_links"), F.lit(0).cast("long").alias("n_linked_texts"))
    return every.where("n_grams > 0").select("doc_id", "key_hi", "key_lo").join(named, ["key_hi", "key_lo"]).select("doc_id", "class_id", "copy_of", "n_links", "n_linked_texts").unionByName(rest)


def one_of_each(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """``documents`` without those that a smaller id of their group stands for; of repeated rows one stays.

    What stays is decided for each text: of a doc_id's different texts, those that stand for their group. A group without an
    id keeps one row, and rows that have neither an id nor a word all stay.
    """
    d = documents(docs)
    every, named = _grouped(d, threshold, RECALL, BLOCK_GRAMS)
    # The class that stands for each group: that of the smallest id; of several with that id, the one of the smallest hash.
    heads = cut(named.where(F.col("copy_of").eqNullSafe(F.col("class_id"))).groupBy("component").agg(F.min("node").alias("node"), F.first("class_id").alias("head_id")).select("node", "head_id"))
    keys = ("key_hi", "key_lo")
    ids = every.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n"), F.max("n_grams").alias("most"), *[f(k).alias(f"{name}_{k}") for k in keys for name, f in (("low", F.min), ("high", F.max))])
    by_text = F.col("doc_id").isNull() | (F.col("low_key_hi") < F.col("high_key_hi")) | (F.col("low_key_lo") < F.col("high_key_lo"))
    ids = cut(ids.select("doc_id", "n", "most", by_text.alias("by_text")))
    one_text = ids.where("NOT by_text")
    keep = cut(one_text.where("most > 0").join(heads.select(F.col("head_id").alias("doc_id")), "doc_id", "left_semi").unionByName(one_text.where("most = 0")))
    kept = d.join(keep.select("doc_id"), "doc_id", "left_semi")
    kept = (kept.dropDuplicates(["doc_id"]) if keep.where("n > 1").limit(1).count() else kept).select(*DOC_COLUMNS)
    if not ids.where("by_text").limit(1).count():
        return kept
    several = d.join(ids.where("by_text").select("doc_id"), "doc_id", "left_semi").unionByName(d.where("doc_id IS NULL"))
    told = with_keys(several.select(*DOC_COLUMNS)).withColumn("node", F.xxhash64(*keys))
    # Copies of a text go before the join, so that a common one is not a task's whole input.
    texts = told.where("n_grams > 0").dropDuplicates(["doc_id", "node"]).join(heads, "node").where(F.col("doc_id").eqNullSafe(F.col("head_id")))
    blank = told.where("n_grams = 0")
    blank = blank.where("doc_id IS NOT NULL").dropDuplicates(["doc_id"]).unionByName(blank.where("doc_id IS NULL"))
    return kept.unionByName(texts.select(*DOC_COLUMNS)).unionByName(blank.select(*DOC_COLUMNS))
