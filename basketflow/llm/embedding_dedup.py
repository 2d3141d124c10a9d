"""Embedding near-dedup by sorted projection passes.

Each pass draws random hyperplanes; a vector's signs, one after another, are its code. The rows of a pass are sorted by code
(ties by a hash of the id, which also cuts runs of equal codes over partitions), and each vector is compared with the next
``window`` ones, also over the partitions' ends. Pairs with cosine ``threshold`` or more, in double precision, are kept as a
forest over each stretch; the union over all passes gives the components. Inside each component all vectors are then compared
with each other in blocks, so links of large groups are whole although each pass looks at bounded windows.

A pair meets in a pass if its vectors share the signs that leave about ``window`` rows together, which takes more signs the
more rows there are. The number of passes is therefore derived from the number of rows and a bounded sample of them, so that
a pair at the threshold meets with probability ``RECALL`` on average over the sample.

Defined cases: null, zero, non-finite vectors and those of another length link with nothing and are kept; equal vectors link;
repeated rows of an id are one vector if they are equal and else count as vectors of their own that give one row each; an
empty table gives no rows; rows without an id link with nothing, are kept and name no component; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from basketflow.llm import blocks, vectors
from basketflow.llm.common import components
from basketflow.session import cut

THRESHOLD, PASSES, WINDOW, BITS = 0.9, 24, 64, 48
#: Expected part of the pairs at the threshold that meet; PASSES is the least number of passes.
RECALL, SAMPLE, ASKED = 0.999, 10_000, 200
BLOCK, ROWS_PER_PARTITION = 1024, 50_000


def planes(dims: int, passes: int, bits: int, seed: int = 5) -> np.ndarray:
    return np.random.default_rng(seed).standard_normal((passes, bits, dims))


def codes(x: np.ndarray, normals: np.ndarray) -> np.ndarray:
    """(rows, passes): the signs of a pass as one number, the first plane in the highest bit."""
    powers = np.int64(1) << np.arange(normals.shape[1] - 1, -1, -1, dtype=np.int64)
    return np.stack([(x @ n.T > 0) @ powers for n in normals], 1)


def passes_for(sample: np.ndarray, n: int, window: int, threshold: float, bits: int = BITS, recall: float = RECALL) -> int:
    """Passes in which a pair at the threshold meets with probability ``recall``, among ``n`` rows like ``sample``.

    Two vectors share a sign with a chance that falls with their angle. For some sample vectors, the least number of signs is
    taken after which ``window`` other rows or fewer are expected to share all of them; rows linked to the vector don't
    count, as they belong to its component. The pair has to share as many.
    """
    cos = np.clip(cosines(sample[:ASKED], sample), -1, 1)
    share = 1 - np.arccos(cos) / np.pi
    share[cos >= threshold] = 0
    grid = np.arange(0, bits + 0.25, 0.25)
    signs = np.full(len(share), float(bits))
    for g in grid[::-1]:
        signs[(share**g).sum(1) * (n / len(sample)) <= window] = g
    meet = (1 - np.arccos(threshold) / np.pi) ** signs
    low, high = 0, PASSES
    while np.mean((1 - meet) ** high) > 1 - recall:
        low, high = high, high * 2
    while high - low > 1:
        mid = (low + high) // 2
        low, high = (mid, high) if np.mean((1 - meet) ** mid) > 1 - recall else (low, mid)
    return max(PASSES, high)


def cosines(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return (a @ b.T) / (np.sqrt((a * a).sum(1))[:, None] * np.sqrt((b * b).sum(1))[None, :])


def _near(x: np.ndarray, window: int, threshold: float) -> tuple[np.ndarray, np.ndarray]:
    """Pairs (i, j), i < j <= i + window, with the cosine."""
    u = x / np.sqrt((x * x).sum(1))[:, None]
    found = [(np.zeros(0, dtype=int), np.zeros(0, dtype=int))]
    for step in range(1, min(window, len(x) - 1) + 1):
        i = np.flatnonzero(np.einsum("ij,ij->i", u[:-step], u[step:]) >= threshold - 1e-9)
        if len(i):
            a, b = x[i], x[i + step]
            exact = (a * b).sum(1) / (np.sqrt((a * a).sum(1)) * np.sqrt((b * b).sum(1)))
            i = i[exact >= threshold]
            found.append((i, i + step))
    return np.concatenate([f[0] for f in found]), np.concatenate([f[1] for f in found])


def _forest(ids: np.ndarray, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    root = blocks.roots(len(ids), a, b)
    some = np.flatnonzero(root != np.arange(len(ids)))
    return ids[some], ids[root[some]]


_OUT = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("sweep", pa.int32()), ("part", pa.int32()), ("place", pa.int64()), ("v", pa.binary())])


def candidate_edges(rows: DataFrame, kind: str, dims: int, threshold: float, passes: int, window: int, bits: int, n: int) -> DataFrame:
    """(a, b): a forest over the verified pairs of each stretch of each pass; ``rows``: node, v (packed)."""
    normals = planes(dims, passes, bits)

    def spread(batches):
        for b in batches:
            if b.num_rows:
                code = codes(vectors.unpacked(b.column(1), kind), normals)
                for p in range(passes):
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(b.num_rows, p, dtype=np.int32)), pa.array(code[:, p]), b.column(0), b.column(1)], ["sweep", "code", "node", "v"])

    parts = max(1, -(-n * passes // ROWS_PER_PARTITION))
    spreaded = rows.select("node", "v").mapInArrow(spread, "sweep int, code long, node long, v binary").withColumn("tie", F.xxhash64("node", "sweep"))
    ordered = spreaded.repartitionByRange(parts, "sweep", "code", "tie").sortWithinPartitions("sweep", "code", "tie").select("sweep", "node", "v")

    def sweep(batches):
        part = TaskContext.get().partitionId()
        tail: tuple[int, np.ndarray, np.ndarray] | None = None  # the last rows of the pass so far
        seen = 0

        def edge_rows(p, ids, x, first):
            k = len(ids)
            return pa.RecordBatch.from_arrays([pa.array(ids), pa.array(np.full(k, -1)), pa.array(np.full(k, p, dtype=np.int32)), pa.array(np.full(k, part, dtype=np.int32)), pa.array(first + np.arange(k)), vectors.packed(x, kind)], schema=_OUT)

        for b in batches:
            of, ids, x = b.column(0).to_numpy(), b.column(1).to_numpy(), vectors.unpacked(b.column(2), kind)
            for p in np.unique(of):
                at = np.flatnonzero(of == p)
                own_ids, own = ids[at], x[at]
                if tail is not None and tail[0] != p:
                    yield edge_rows(tail[0], tail[1], tail[2], 1 << 40)  # where a pass ends here
                    tail, seen = None, 0
                if seen < window:
                    k = min(window - seen, len(at))
                    yield edge_rows(p, own_ids[:k], own[:k], seen)
                seen += len(at)
                if tail is not None:
                    own_ids, own = np.concatenate([tail[1], own_ids]), np.concatenate([tail[2], own])
                a, z = _forest(own_ids, *_near(own, window, threshold))
                if len(a):
                    yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(z), pa.array(np.full(len(a), p, dtype=np.int32)), pa.array(np.full(len(a), -1, dtype=np.int32)), pa.array(np.zeros(len(a), dtype=np.int64)), pa.nulls(len(a), pa.binary())], schema=_OUT)
                tail = (p, own_ids[-window:], own[-window:])
        if tail is not None:
            yield edge_rows(tail[0], tail[1], tail[2], 1 << 40)

    out = cut(ordered.mapInArrow(sweep, "a long, b long, sweep int, part int, place long, v binary"))
    inner = out.where("b <> -1 OR v IS NULL").select("a", "b")
    # The end of one partition beside the start of the next one: at most two windows for each pair of partitions.
    ends = out.where("v IS NOT NULL").withColumn("seam", F.when(F.col("place") >= 1 << 40, F.col("part") + 1).otherwise(F.col("part")))

    def seam(table: pa.Table) -> pa.Table:
        place = table.column("place").to_numpy()
        order = np.lexsort((place, place < 1 << 40))  # ends first
        table = table.take(pa.array(order))
        a, b = _forest(table.column("a").to_numpy(), *_near(vectors.unpacked(table.column("v"), kind), window, threshold))
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    return inner.unionByName(ends.groupBy("sweep", "seam").applyInArrow(seam, "a long, b long"))


def linked(members: DataFrame, kind: str, threshold: float, block: int = BLOCK) -> DataFrame:
    """(node, links): links of each member (component, node, v, copies) inside its component, weighed by copies."""

    def run(table: pa.Table) -> pa.Table:
        node, own, copies = (table.column(c).to_numpy() for c in ("node", "own", "copies"))
        x = vectors.unpacked(table.column("v"), kind)
        out = [(np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64))]
        for at in blocks.groups(table.column("component").to_numpy(), table.column("i").to_numpy(), table.column("j").to_numpy()):
            i, j = table.column("i")[int(at[0])].as_py(), table.column("j")[int(at[0])].as_py()
            near = cosines(x[at], x[at]) >= threshold
            np.fill_diagonal(near, False)
            if i != j:
                near &= own[at][:, None] != own[at][None, :]
            out.append((node[at], near @ copies[at]))
        return pa.table({"node": np.concatenate([o[0] for o in out]), "links": np.concatenate([o[1] for o in out]).astype(np.int64)})

    tasks = blocks.dealt(members, "component", "node", block)
    return tasks.select("task", "component", "i", "j", "own", "node", "copies", "v").groupBy("task").applyInArrow(run, "node long, links long").groupBy("node").agg(F.sum("links").alias("links"))


def dedup(rows: DataFrame, threshold: float = THRESHOLD, passes: int | None = None, window: int = WINDOW, bits: int = BITS, block: int = BLOCK, recall: float = RECALL) -> DataFrame:
    """One row per row of (vec_id, embedding): vec_id, n_links, component_id, kept."""
    named = rows.select(F.col("vec_id").cast("long").alias("vec_id"), "embedding", F.when(F.col("vec_id").isNotNull(), F.xxhash64("embedding")).alias("node"))
    kind = vectors.component_type(named)
    good = vectors.usable(named.where("node IS NOT NULL"))

    def pack(batches):
        for b in batches:
            v = vectors.packed(vectors.matrix(b.column(1)), kind) if b.num_rows else pa.array([], pa.binary())
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), v], ["vec_id", "node", "v"])

    packed = good.mapInArrow(pack, "vec_id long, node long, v binary")
    # Equal vectors are one node, named by a hash of the vector; its copies link with each other.
    nodes = cut(packed.groupBy("node", "v").agg(F.min("vec_id").alias("vec_id"), F.count_distinct("vec_id").alias("copies")))
    n = nodes.count()
    if not n:
        return named.select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept"))
    dims = len(nodes.first()["v"]) // np.dtype(kind).itemsize
    if passes is None:
        some = nodes.where(F.pmod(F.xxhash64("node", F.lit("sample")), F.lit(1 << 30)) < min(1.0, SAMPLE / n) * (1 << 30)).select("v")
        some = [bytes(r["v"]) for r in some.orderBy(F.xxhash64("v")).limit(SAMPLE).collect()] or [bytes(nodes.first()["v"])]
        passes = passes_for(np.frombuffer(b"".join(some), dtype=kind).reshape(len(some), -1).astype(np.float64), n, window, threshold, bits, recall)
    parts = components(candidate_edges(nodes, kind, dims, threshold, passes, window, bits, n))
    members = cut(nodes.join(parts, "node"))
    counts = linked(members.select("component", "node", "copies", "v"), kind, threshold, block)
    least = members.groupBy("component").agg(F.min("vec_id").alias("component_id"))
    ends = members.select("node", "component").join(least, "component").join(counts, "node").select("node", "component_id", "links")
    known = nodes.select("node", F.col("vec_id").alias("least"), "copies").join(ends, "node", "left").select("node", F.coalesce("component_id", "least").alias("component_id"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"))
    one = named.select("vec_id", "node").join(known, "node", "left")
    component = F.coalesce("component_id", "vec_id")
    return one.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(F.col("vec_id") == component, F.lit(True)).alias("kept"))
