"""Closed sets over a sliding window by watching the boundary between closed sets, other frequent sets and infrequent ones.

A monitor holds a tree of nodes over the window's items, in one order of the items:

* gateway: infrequent, but its parent and that parent's other child without its parent's last item are frequent;
* unpromising: frequent, but an item before its last one comes in all of its transactions, so another branch holds its closure;
* intermediate: frequent and promising, but with a child of the same count;
* closed: the rest of the frequent nodes.

Gateways and unpromising nodes have no children. When the window slides, only nodes inside an arriving or expiring transaction
are looked at again; the others, and all below them, stay as they are. A window has to fit the memory of one task, as the
method says. Streams are cut into ranges of slides that are watched side by side: each range starts from the window before it.
"""

from __future__ import annotations

from collections import Counter

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from basketflow.functions.thresholds import Number, min_count, support_level
from basketflow.session import stored as cut

GATEWAY, UNPROMISING, INTERMEDIATE, CLOSED = "gateway", "unpromising", "intermediate", "closed"


class BoundaryMonitor:
    """The tree over one window of ``width`` places."""

    def __init__(self, theta: Number, width: int):
        self.theta, self.width = support_level(theta), width
        self.window: dict[int, tuple] = {}
        self.masks: dict[str, int] = {}
        self.nodes: dict[tuple, tuple[int, str]] = {}
        self.tails: dict[tuple, tuple[str, ...]] = {}
        self.least, self.anew, self.visited = 0, True, 0

    def slide(self, arrivals: list[tuple[int, tuple]], start: int) -> Counter:
        """Take in (place, items); places up to ``start`` expire. Returns how many nodes went from one class to another."""
        changed = [self.window.pop(p) for p in [p for p in self.window if p <= start]]
        for p, items in arrivals:
            if p > start:
                self.window[p] = items
                changed.append(items)
        self.masks = {x: 0 for items in self.window.values() for x in items}
        for p, items in self.window.items():
            for x in items:
                self.masks[x] |= 1 << (p % self.width)  # a place keeps its bit while it is in the window
        least = max(1, min_count(self.theta, len(self.window)))
        self.anew, self.least, self.visited = least != self.least, least, 0
        before = dict(self.nodes)
        self._children((), tuple(sorted(self.masks)), (1 << self.width) - 1, [frozenset(t) for t in changed])
        moved = Counter()
        for s in before.keys() | self.nodes.keys():
            old, new = (d[s][1] if s in d else "none" for d in (before, self.nodes))
            if old != new:
                moved[old, new] += 1
        return moved

    def _forget(self, node: tuple) -> None:
        """Drop what lies below a node."""
        for x in self.tails.pop(node, ()):
            self._forget((*node, x))
            self.nodes.pop((*node, x), None)

    def _children(self, node: tuple, tails: tuple[str, ...], mask: int, changed: list[frozenset]) -> bool:
        """Look at the children of a frequent, promising node by its later items; whether one of them has its count."""
        for x in self.tails.get(node, ()):
            if x not in tails:
                self._forget((*node, x))
                self.nodes.pop((*node, x), None)
        self.tails[node] = tails
        own = {x: mask & self.masks[x] for x in tails}
        frequent = tuple(x for x in tails if own[x].bit_count() >= self.least)
        for x in tails:
            child, later = (*node, x), tuple(y for y in frequent if y > x)
            touched = [t for t in changed if x in t]
            known = child in self.nodes and self.tails.get(child, later) == later
            if touched or self.anew or not known:
                self._look(child, later, own[x], touched)
        return any(m == mask for m in own.values())

    def _look(self, node: tuple, later: tuple[str, ...], mask: int, changed: list[frozenset]) -> None:
        self.visited += 1
        count = mask.bit_count()
        if count < self.least:
            self._forget(node)
            self.nodes[node] = (count, GATEWAY)
        elif any(x < node[-1] and x not in node and not mask & ~m for x, m in self.masks.items()):
            self._forget(node)
            self.nodes[node] = (count, UNPROMISING)
        else:
            same = self._children(node, later, mask, changed)
            self.nodes[node] = (count, INTERMEDIATE if same else CLOSED)


_OUT = pa.schema([("win_end", pa.int64()), ("kind", pa.string()), ("itemset", pa.list_(pa.string())), ("old", pa.string()), ("new", pa.string()), ("cnt", pa.int64())])


def monitor(tx: DataFrame, width: int, slide: int, theta: Number, place: str = "place", slides_per_range: int | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """The monitor over the windows W[end - width + 1, end] of all ends = slide, 2 * slide, ... (the last may be cut short):

    ((win_end, level, itemset, cnt) of the closed frequent sets, (win_end, class, nodes) of the tree, (win_end, old, new, nodes)
    of its nodes that changed their class). ``place`` numbers arrivals from 1; ``width`` is a multiple of ``slide``. A range of
    slides is one task; transactions before its first slide are copied to it for one window and one slide.
    """
    if width % slide:
        raise ValueError("the width must be a multiple of the slide")
    panes = width // slide
    each = slides_per_range or 4 * (panes + 1)
    at = F.floor((F.col(place) - 1) / slide).cast("long")
    last = tx.agg(F.floor((F.max(place) - 1) / slide).cast("long").alias("last"))
    # Slide j is read by the ranges of slides j..j + panes.
    ranges = F.sequence(F.floor(at / each).cast("long"), F.floor(F.least(at + panes, F.col("last")) / each).cast("long"))
    dealt = tx.crossJoin(F.broadcast(last)).select(F.explode(ranges).alias("part"), F.col(place).cast("long").alias("at"), F.col("items").cast("array<string>").alias("items"))
    ordered = dealt.repartition("part").sortWithinPartitions("part", "at")

    def watch(batches):
        part, tree, now, waiting, rows = None, None, None, [], []

        def finish():
            """The slide that is full."""
            end = (now + 1) * slide
            moved = tree.slide(waiting, end - width)
            if now < part * each:
                return  # the window before the range
            rows.extend({"win_end": end, "kind": "closed", "itemset": list(s), "cnt": n} for s, (n, c) in tree.nodes.items() if c == CLOSED)
            rows.extend({"win_end": end, "kind": "class", "new": c, "cnt": n} for c, n in Counter(c for _, c in tree.nodes.values()).items())
            rows.append({"win_end": end, "kind": "class", "new": "looked at", "cnt": tree.visited})
            if now:
                rows.extend({"win_end": end, "kind": "moved", "old": a, "new": b, "cnt": n} for (a, b), n in moved.items())

        for b in batches:
            for own, place_at, items in zip(*(c.to_pylist() for c in b.columns), strict=True):
                j = (place_at - 1) // slide
                if own != part:
                    if tree is not None:
                        finish()
                    part, tree, now, waiting = own, BoundaryMonitor(theta, width), max(j, own * each - 1), []
                while j > now:
                    finish()
                    now, waiting = now + 1, []
                waiting.append((place_at, tuple(sorted(items))))
            if rows:
                yield pa.RecordBatch.from_pylist(rows, schema=_OUT)
                rows.clear()
        if tree is not None:
            finish()
            yield pa.RecordBatch.from_pylist(rows, schema=_OUT)

    out = cut(ordered.mapInArrow(watch, "win_end long, kind string, itemset array<string>, old string, new string, cnt long"))
    closed = out.where("kind = 'closed'").select("win_end", F.size("itemset").alias("level"), "itemset", "cnt")
    classes = out.where("kind = 'class'").select("win_end", F.col("new").alias("class"), F.col("cnt").alias("nodes"))
    return closed, classes, out.where("kind = 'moved'").select("win_end", "old", "new", F.col("cnt").alias("nodes"))
