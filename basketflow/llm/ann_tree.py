"""Approximate nearest neighbours by a hierarchical k-means tree with best-bin-first search.

1. The tree is fitted on a bounded sample: ``SAMPLE`` vectors, of large tables one in ``SAMPLE_ONE_IN`` up to ``SAMPLE_MOST``,
   so that the number of leaves grows with the rows as long as the tree fits every task. Each node's vectors are clustered by
   k-means into ``BRANCHES`` children until a node has ``LEAF`` sample vectors or fewer. Every row is then indexed: it goes
   down to the leaf of its nearest centroids.
2. A query walks the tree through a priority queue of nodes by their centroids' distance, nearest first, and so names leaves
   in the order in which it would visit them.
3. How many leaves to visit is calibrated: a bounded set of queries is answered exactly by one pass over all rows, and visits
   are widened until the neighbours found in the visited leaves reach ``RECALL`` of theirs. A query whose leaves then hold few
   rows goes on until they hold ``HOLD`` times ``k`` rows of other ids, or all leaves are visited.
4. Queries meet the rows of their leaves in groups of bounded size (large leaves and large query sets are cut into chunks);
   each group returns its best ``k`` for each query by exact distances in double precision.

Defined cases: null, zero, non-finite vectors and those of another length take no part, as queries or as candidates; a query
never finds rows of its own id; equal distances go to the smaller id; with fewer than ``k`` candidates all are found; repeated
rows are found each, but an id asks once (with the least of its packed vectors, if it has several); rows without an id take
no part; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

import heapq
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from basketflow.llm import vectors
from basketflow.session import cut

K, SAMPLE, BRANCHES, LEAF = 10, 20_000, 8, 64
CALIBRATION, RECALL, HOLD = 200, 0.96, 8
SAMPLE_ONE_IN, SAMPLE_MOST = 20, 200_000
CHUNK, QUERY_CHUNK = 20_000, 50_000


@dataclass
class KMeansTree:
    """Nodes as arrays: centroid, children (first, number; none in a leaf) and the leaf's number or -1."""

    centroid: np.ndarray
    first: np.ndarray
    children: np.ndarray
    leaf: np.ndarray

    @property
    def leaves(self) -> int:
        return int(self.leaf.max(initial=-1)) + 1

    @classmethod
    def fit(cls, x: np.ndarray, branches: int = BRANCHES, leaf: int = LEAF, seed: int = 3) -> KMeansTree:
        rng = np.random.default_rng(seed)
        centroid, first, children = [x.mean(0)], [0], [0]
        todo = [(0, np.arange(len(x)))]
        while todo:
            node, at = todo.pop()
            if len(at) <= leaf:
                continue
            centers, label = _kmeans(x[at], branches, rng)
            if len(centers) < 2:  # equal vectors
                continue
            first[node], children[node] = len(centroid), len(centers)
            for c in range(len(centers)):
                todo.append((len(centroid), at[label == c]))
                centroid.append(centers[c])
                first.append(0)
                children.append(0)
        children = np.array(children)
        number = np.where(children == 0, np.cumsum(children == 0) - 1, -1)
        return cls(np.array(centroid), np.array(first), children, number)

    def assign(self, x: np.ndarray) -> np.ndarray:
        """The leaf of each vector."""
        node = np.zeros(len(x), dtype=np.int64)
        while True:
            inner = np.flatnonzero(self.children[node] > 0)
            if not len(inner):
                return self.leaf[node]
            for n in np.unique(node[inner]):
                at = inner[node[inner] == n]
                c = self.centroid[self.first[n] : self.first[n] + self.children[n]]
                node[at] = self.first[n] + np.argmin(_squares(x[at], c), 1)

    def visits(self, query: np.ndarray, most: int, rows: np.ndarray | None = None, least: int = 0) -> list[int]:
        """The first ``most`` leaves of a best-bin-first walk, and more until they hold ``least`` of ``rows`` (by leaf)."""
        queue, out, held = [(0.0, 0)], [], 0
        while queue and (len(out) < most or held < least):
            _, n = heapq.heappop(queue)
            if self.leaf[n] >= 0:
                out.append(int(self.leaf[n]))
                held += 0 if rows is None else int(rows[self.leaf[n]])
                continue
            a, k = int(self.first[n]), int(self.children[n])
            d = self.centroid[a : a + k] - query
            for c, v in enumerate(np.einsum("ij,ij->i", d, d).tolist()):
                heapq.heappush(queue, (v, a + c))
        return out


def _squares(x: np.ndarray, c: np.ndarray) -> np.ndarray:
    return (x * x).sum(1)[:, None] - 2 * x @ c.T + (c * c).sum(1)[None, :]


def _kmeans(x: np.ndarray, k: int, rng: np.random.Generator, rounds: int = 8) -> tuple[np.ndarray, np.ndarray]:
    centers = np.unique(x[rng.choice(len(x), min(k, len(x)), replace=False)], axis=0)
    label = np.zeros(len(x), dtype=int)
    for _ in range(rounds):
        label = np.argmin(_squares(x, centers), 1)
        used = np.unique(label)
        centers = np.stack([x[label == c].mean(0) for c in used])
        label = np.searchsorted(used, label)
    label = np.argmin(_squares(x, centers), 1)
    used = np.unique(label)
    return centers[used], np.searchsorted(used, label)


def best(query_ids: np.ndarray, q: np.ndarray, ids: np.ndarray, x: np.ndarray, k: int):
    """(query, candidate, distance) places of each query's k nearest, exact; a query's own id is no candidate."""
    out = []
    if not len(ids) or not len(q):
        return [np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64), np.zeros(0)]
    norms = (x * x).sum(1)
    for lo in range(0, len(q), 256):
        part = q[lo : lo + 256]
        rough = norms[None, :] - 2 * part @ x.T + (part * part).sum(1)[:, None]
        slack = 1e-9 * (norms.max() + (part * part).sum(1))
        for i in range(len(part)):
            d = np.where(ids == query_ids[lo + i], np.inf, rough[i])
            limit = np.partition(d, k - 1)[k - 1] + slack[i] if len(d) > k else np.inf
            at = np.flatnonzero((d <= limit) & (d < np.inf))
            diff = x[at] - part[i]
            exact = np.sqrt((diff * diff).sum(1))
            order = np.lexsort((ids[at], exact))[:k]
            out.append((np.full(len(order), lo + i), at[order], exact[order]))
    return [np.concatenate(c) for c in zip(*out, strict=True)]


def calibrated_visits(indexed: DataFrame, tree: KMeansTree, queries: list, kind: str, k: int, recall: float) -> int:
    """The visits at which the calibration queries have found the wanted part of their exact neighbours."""
    query_ids = np.array([r["vec_id"] for r in queries])
    q = np.stack([np.frombuffer(bytes(r["v"]), dtype=kind).astype(np.float64) for r in queries])

    def run(batches):
        for b in batches:
            if b.num_rows:
                i, at, d = best(query_ids, q, b.column(0).to_numpy(), vectors.unpacked(b.column(1), kind), k)
                yield pa.RecordBatch.from_arrays([pa.array(i), b.column(0).take(pa.array(at)), b.column(2).take(pa.array(at)), pa.array(d)], ["q", "vec_id", "leaf", "d"])

    rank = F.row_number().over(Window.partitionBy("q").orderBy("d", "vec_id"))
    true = indexed.select("vec_id", "v", "leaf").mapInArrow(run, "q long, vec_id long, leaf int, d double").withColumn("r", rank).where(F.col("r") <= k).select("q", "leaf").collect()
    if not true:
        return tree.leaves
    order = [{leaf: n + 1 for n, leaf in enumerate(tree.visits(v, tree.leaves))} for v in q]
    needed = np.sort([order[r["q"]][r["leaf"]] for r in true])
    return int(needed[max(0, int(np.ceil(recall * len(needed))) - 1)])


def nearest(rows: DataFrame, is_query: Column, k: int = K, recall: float = RECALL, sample: int = SAMPLE, leaf: int = LEAF, chunk: int = CHUNK, query_chunk: int = QUERY_CHUNK) -> DataFrame:
    """query_id, rank, vec_id, score of the k nearest found for each row of (vec_id, embedding) with ``is_query``."""
    spark = rows.sparkSession
    kind = vectors.component_type(rows)
    good = vectors.usable(rows.select(F.col("vec_id").cast("long").alias("vec_id"), "embedding").where("vec_id IS NOT NULL"))

    def pack(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), vectors.packed(vectors.matrix(b.column(1)), kind) if b.num_rows else pa.array([], pa.binary())], ["vec_id", "v"])

    packed = cut(good.mapInArrow(pack, "vec_id long, v binary"))
    n = packed.count()
    sample = max(sample, min(n // SAMPLE_ONE_IN, SAMPLE_MOST))
    rate = min(1.0, sample / max(n, 1))
    fitted = packed.where(F.pmod(F.xxhash64("vec_id", F.lit("tree sample")), F.lit(1 << 30)) < rate * 0.97 * (1 << 30)).select("vec_id", "v").collect() if n > sample else packed.collect()
    empty = spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    if not fitted:
        return empty
    fitted.sort(key=lambda r: (r["vec_id"], bytes(r["v"])))
    tree = KMeansTree.fit(np.frombuffer(b"".join(bytes(r["v"]) for r in fitted), dtype=kind).reshape(len(fitted), -1).astype(np.float64), leaf=leaf)

    def index(batches):
        for b in batches:
            if b.num_rows:
                yield pa.RecordBatch.from_arrays([*b.columns, pa.array(tree.assign(vectors.unpacked(b.column(1), kind)).astype(np.int32))], ["vec_id", "v", "leaf"])

    indexed = cut(packed.mapInArrow(index, "vec_id long, v binary, leaf int"))
    asked = cut(indexed.where(is_query).groupBy("vec_id").agg(F.min("v").alias("v")))
    calibration = asked.orderBy(F.xxhash64("vec_id", F.lit("calibration")), "vec_id").limit(CALIBRATION).select("vec_id", "v").collect()
    if not calibration:
        return empty
    visits = calibrated_visits(indexed, tree, calibration, kind, k, recall)

    held = np.zeros(tree.leaves, dtype=np.int64)
    for r in indexed.groupBy("leaf").count().collect():  # a row for each leaf of the bounded tree
        held[r["leaf"]] = r["count"]
    # Rows of a query's own id are no candidates.
    own = indexed.groupBy("vec_id").agg(F.count(F.lit(1)).alias("own"))

    def walk(batches):
        for b in batches:
            if b.num_rows:
                lists = [tree.visits(v, visits, held, HOLD * k + own) for v, own in zip(vectors.unpacked(b.column(1), kind), b.column(2).to_pylist(), strict=True)]
                yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(lists, pa.list_(pa.int32()))], ["vec_id", "v", "leaves"])

    walks = cut(asked.select("vec_id", "v").join(own, "vec_id").mapInArrow(walk, "vec_id long, v binary, leaves array<int>").select("vec_id", "v", F.explode("leaves").alias("leaf")))
    # A row for each leaf of the bounded tree: into how many chunks its rows and its queries are cut. Only the rows of a leaf
    # that more than a chunk of queries visit go to more than one task.
    visitors = walks.groupBy("leaf").agg(F.ceil(F.count(F.lit(1)) / query_chunk).cast("int").alias("query_chunks"))
    sizes = cut(indexed.groupBy("leaf").agg(F.ceil(F.count(F.lit(1)) / chunk).cast("int").alias("chunks")).join(visitors, "leaf"))
    place = lambda c: F.explode(F.sequence(F.lit(0), F.col(c) - 1))
    part = lambda salt, c: F.pmod(F.xxhash64("vec_id", F.lit(salt)), F.col(c)).cast("int")
    left = walks.join(F.broadcast(sizes), "leaf").select("leaf", place("chunks").alias("chunk"), part("query", "query_chunks").alias("qc"), "vec_id", "v")
    right = indexed.join(F.broadcast(sizes), "leaf").select("leaf", part("chunk", "chunks").alias("chunk"), place("query_chunks").alias("qc"), "vec_id", "v")
    keys = ["leaf", "chunk", "qc"]

    def search(a: pa.Table, b: pa.Table) -> pa.Table:
        query_ids, ids = a.column("vec_id").to_numpy(), b.column("vec_id").to_numpy()
        i, at, d = best(query_ids, vectors.unpacked(a.column("v"), kind), ids, vectors.unpacked(b.column("v"), kind), k)
        return pa.table({"query_id": pa.array(query_ids[i], pa.int64()), "vec_id": pa.array(ids[at], pa.int64()), "score": pa.array(d, pa.float64())})

    found = left.groupBy(*keys).cogroup(right.groupBy(*keys)).applyInArrow(search, "query_id long, vec_id long, score double")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy("score", "vec_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
