"""Other kinds of patterns: sequences, labelled edge patterns of graphs, rooted ordered subtrees of node streams."""

from __future__ import annotations

import re

import pyarrow as pa
from pyspark.ml.fpm import PrefixSpan
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from basketflow.functions.thresholds import Number, min_count, support_level
from basketflow.session import stored as cut


def sequences(rows: DataFrame, theta: Number, max_length: int, boundary: str = "ge") -> DataFrame:
    """(sequence, cnt) by Spark's PrefixSpan over (sid, step, item) rows: a step's items are one element of its sequence.

    A sequence is text: elements parted by ``>``, items of an element by ``|``.
    """
    elements = rows.groupBy("sid", "step").agg(F.array_sort(F.collect_set("item")).alias("items"))
    whole = cut(elements.groupBy("sid").agg(F.sort_array(F.collect_list(F.struct("step", "items"))).alias("s")).select(F.transform("s", lambda x: x["items"]).alias("sequence")))
    n = whole.count()
    least = min_count(support_level(theta), n, boundary)
    found = PrefixSpan(minSupport=max(0.0, (least - 0.5) / max(n, 1)), maxPatternLength=max_length, sequenceCol="sequence").findFrequentSequentialPatterns(whole)
    return found.where(F.col("freq") >= least).select(F.array_join(F.transform("sequence", lambda e: F.array_join(F.array_sort(e), "|")), ">").alias("sequence"), F.col("freq").alias("cnt"))


def edge_patterns(edges: DataFrame, theta: Number, boundary: str = "gt") -> DataFrame:
    """(pattern, cnt) of labelled patterns with one or two edges; ``edges``: gid, src_label, dst, dst_label.

    All edges of a graph leave one source, so two edges form a star; they lead to different nodes. Support counts graphs.
    Two edges need no self-join: a graph has a star of two labels if it has nodes of both, of one label if it has two nodes.
    """
    least = min_count(support_level(theta), edges.select("gid").distinct().count(), boundary)
    nodes = edges.groupBy("gid", "src_label", "dst_label").agg(F.count_distinct("dst").alias("n"))
    one = nodes.select("gid", F.concat("src_label", F.lit("->"), "dst_label").alias("pattern"))
    labels = nodes.groupBy("gid", "src_label").agg(F.array_sort(F.collect_list(F.struct("dst_label", "n"))).alias("l"))
    twice = F.transform(F.filter("l", lambda x: x["n"] > 1), lambda x: F.concat(x["dst_label"], F.lit("+"), x["dst_label"]))
    mixed = F.flatten(F.transform("l", lambda x, i: F.transform(F.slice("l", i + 2, F.greatest(F.size("l") - i - 1, F.lit(0))), lambda y: F.concat(x["dst_label"], F.lit("+"), y["dst_label"]))))
    two = labels.select("gid", "src_label", F.explode(F.concat(twice, mixed)).alias("p")).select("gid", F.concat("src_label", F.lit("->"), "p").alias("pattern"))
    return one.unionByName(two).groupBy("pattern").agg(F.count_distinct("gid").alias("cnt")).where(F.col("cnt") >= least)


def two_edge_patterns(edges: DataFrame, theta: Number, boundary: str = "gt") -> DataFrame:
    """(pattern, cnt) of labelled patterns with one edge or two that share a node; ``edges``: gid, src, src_label, dst, dst_label.

    ``a->b`` is an edge, ``a->b->c`` a path over three nodes, ``a->b+c`` two edges out of one node, ``a+b->c`` two into one.
    Support counts graphs. Edges aren't joined with edges: a node's neighbours are folded to counts by label, and pairs are
    made of labels, so a node costs at most the square of the number of labels.
    """
    least = min_count(support_level(theta), edges.select("gid").distinct().count(), boundary)
    one = edges.select("gid", F.concat("src_label", F.lit("->"), "dst_label").alias("pattern")).distinct()
    side = lambda at, label, other, other_label, name: edges.groupBy("gid", F.col(at).alias("node"), F.col(label).alias("label"), F.col(other_label).alias("near")).agg(F.count_distinct(other).alias("n"), F.min(other).alias("one")).groupBy("gid", "node", "label").agg(F.array_sort(F.collect_list(F.struct("near", "n", "one"))).alias(name))
    outs, ins = side("src", "src_label", "dst", "dst_label", "outs"), side("dst", "dst_label", "src", "src_label", "ins")

    def stars(c: str):
        twice = F.transform(F.filter(c, lambda x: x["n"] > 1), lambda x: F.concat(x["near"], F.lit("+"), x["near"]))
        mixed = F.flatten(F.transform(c, lambda x, i: F.transform(F.slice(c, i + 2, F.greatest(F.size(c) - i - 1, F.lit(0))), lambda y: F.concat(x["near"], F.lit("+"), y["near"]))))
        return F.explode(F.concat(twice, mixed)).alias("pair")

    out_stars = outs.select("gid", "label", stars("outs")).select("gid", F.concat("label", F.lit("->"), "pair").alias("pattern"))
    in_stars = ins.select("gid", "label", stars("ins")).select("gid", F.concat("pair", F.lit("->"), "label").alias("pattern"))
    # A path needs two different ends: one node on both sides doesn't make one.
    ends = F.flatten(F.transform("ins", lambda a: F.transform(F.filter("outs", lambda b: ~((a["n"] == 1) & (b["n"] == 1) & (a["one"] == b["one"]))), lambda b: F.concat(a["near"], F.lit("->"), F.col("label"), F.lit("->"), b["near"]))))
    paths = ins.join(outs, ["gid", "node", "label"]).select("gid", F.explode(ends).alias("pattern"))
    return one.unionByName(out_stars).unionByName(in_stars).unionByName(paths).groupBy("pattern").agg(F.count_distinct("gid").alias("cnt")).where(F.col("cnt") >= least)


_TAG = re.compile(r"<!--.*?-->|<(script|style)\b.*?</\1\s*>|<(/?)([a-zA-Z][a-zA-Z0-9]*)[^>]*>", re.S | re.I)
_VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())


def html_nodes(pages: DataFrame, tid: str, html: str) -> DataFrame:
    """(tree_id, pre, depth, label): the elements of each page in left-most order, as the tags open and close."""

    def run(batches):
        for b in batches:
            out = [[], [], [], []]
            for tree, markup in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                stack, pre = [], 0
                for m in _TAG.finditer(markup or ""):
                    if m[3] is None:
                        continue
                    label = m[3].lower()
                    if m[2]:
                        if label in stack:
                            while stack.pop() != label:
                                pass
                        continue
                    for column, v in zip(out, (tree, pre, len(stack), label), strict=True):
                        column.append(v)
                    pre += 1
                    if label not in _VOID:
                        stack.append(label)
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, (pa.int64(), pa.int64(), pa.int32(), pa.string()), strict=True)], ["tree_id", "pre", "depth", "label"])

    return pages.select(F.col(tid).alias("tree_id"), F.col(html).alias("html")).mapInArrow(run, "tree_id long, pre long, depth int, label string")


def with_parent(nodes: DataFrame) -> DataFrame:
    """``parent``: the last node before with a smaller depth by one, found per depth in pre-order."""
    above = nodes.select("tree_id", (F.col("depth") + 1).alias("depth"), F.col("pre").alias("up"), F.lit(None).cast("string").alias("label"), F.col("pre").alias("pre"))
    own = nodes.select("tree_id", "depth", F.lit(None).cast("long").alias("up"), "label", "pre")
    order = Window.partitionBy("tree_id", "depth").orderBy("pre").rowsBetween(Window.unboundedPreceding, -1)
    return above.unionByName(own).withColumn("parent", F.last("up", ignorenulls=True).over(order)).where("label IS NOT NULL").select("tree_id", "pre", "depth", "label", "parent")


def trees(nodes: DataFrame, theta: Number, max_size: int, boundary: str = "gt") -> DataFrame:
    """(pattern, size, cnt) of frequent induced ordered subtrees by right-most extension; support counts trees.

    ``nodes``: tree_id, pre, depth, label. A pattern is text: label and depth of its nodes in pre-order. An occurrence is its
    right-most path. To extend at an inner node of the path only the earliest occurrence under it matters, so the number of
    occurrences grows with the nodes, not with the pairs of siblings.
    """
    n = nodes.select("tree_id").distinct().count()
    least = min_count(support_level(theta), n, boundary)
    tree = cut(with_parent(nodes))

    def frequent(occurrences: DataFrame) -> DataFrame:
        held = cut(occurrences)
        good = cut(held.groupBy("pattern", "size").agg(F.count_distinct("tree_id").alias("cnt")).where(F.col("cnt") >= least))
        return cut(held.join(good.select("pattern"), "pattern", "left_semi")), good

    now, found = frequent(tree.select("tree_id", F.concat("label", F.lit(":0")).alias("pattern"), F.lit(1).alias("size"), F.array("pre").alias("path")))
    child = tree.select("tree_id", F.col("parent").alias("at"), F.col("pre").alias("new"), "label")
    for size in range(2, max_size + 1):
        if now.limit(1).count() == 0:
            break
        below = now.select("tree_id", "pattern", "path", F.element_at("path", -1).alias("at")).join(child, ["tree_id", "at"]).select("tree_id", "pattern", "path", "new", "label")
        parts = [below]
        for depth in range(1, size - 1):
            kept = now.where(F.size("path") > depth).groupBy("tree_id", "pattern", F.slice("path", 1, depth).alias("path")).agg(F.min(F.element_at("path", -1)).alias("last"))
            parts.append(kept.withColumn("at", F.element_at("path", -1)).join(child, ["tree_id", "at"]).where("new > last").select("tree_id", "pattern", "path", "new", "label"))
        grown = parts[0]
        for p in parts[1:]:
            grown = grown.unionByName(p)
        grown = grown.select("tree_id", F.concat("pattern", F.lit(" "), "label", F.lit(":"), F.size("path").cast("string")).alias("pattern"), F.lit(size).alias("size"), F.concat("path", F.array("new")).alias("path")).distinct()
        now, good = frequent(grown)
        found = found.unionByName(good)
    return found
