"""The elimination miner's core: one transaction at a time, in plain Python, without Spark.

Pairs are kept by group elimination: whenever as many different pairs are held as ``per_elimination`` transactions bring on
average, every pair loses one and the deeper levels are counted on the transactions since the last elimination, a set only
where all its subsets survive; then they lose one too. A set's count is at most ``c`` (the eliminations so far) under its
support. Single items are counted exactly.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterable, Sequence
from dataclasses import dataclass, field
from functools import cached_property
from itertools import chain, combinations

import numpy as np

from basketflow.functions.thresholds import Limits, pairs


@dataclass
class PairRate:
    """How many pairs a transaction brings: a constant, a plain mean, or a mean that forgets eliminated transactions."""

    per_elimination: int
    mode: str = "weighted"
    fixed: int | None = None
    n: int = 0
    x: int = 0

    def observe(self, length: int) -> None:
        self.n += 1
        self.x += pairs(length)

    @property
    def value(self) -> int:
        if self.mode == "fixed":
            return pairs(self.fixed)
        return -(-self.x // self.n) if self.n > 0 else 0

    def over(self, held: int) -> bool:
        if self.mode == "mean":  # without rounding, as the mean stands
            return self.n > 0 and held * self.n >= self.per_elimination * self.x > 0
        f = self.value
        return f > 0 and held >= self.per_elimination * f

    def fired(self) -> None:
        if self.mode == "weighted":
            f = self.value
            self.n -= self.per_elimination
            self.x -= self.per_elimination * f
            if self.n <= 0 or self.x <= 0:
                self.n, self.x = max(self.n, 0), max(self.x, 0)


@dataclass
class EliminationMiner:
    limits: Limits
    txn_len: int | None = None
    pair_rate: str = "weighted"
    bounded: bool = True
    max_k: int | None = None
    n: int = 0
    c: int = 0
    peak_pairs: int = 0
    longest_buffer: int = 0
    levels: dict[int, dict[tuple, int]] = field(default_factory=lambda: {1: {}, 2: {}})
    buffer: list[tuple] = field(default_factory=list)
    trace: list[tuple[int, int, int, int]] = field(default_factory=list)

    def __post_init__(self) -> None:
        mode = "fixed" if self.txn_len is not None else self.pair_rate
        self.rate = PairRate(self.limits.per_elimination, mode, self.txn_len)

    def add(self, items: Sequence) -> None:
        t = tuple(items)
        if self.txn_len is not None and len(t) != self.txn_len:
            raise ValueError(f"a transaction has {len(t)} items, not {self.txn_len}")
        self.n += 1
        self.buffer.append(t)
        self._count(1, (t,))
        self._count(2, (t,))
        self.rate.observe(len(t))
        self.peak_pairs = max(self.peak_pairs, len(self.levels[2]))
        if self.rate.over(len(self.levels[2])):
            self._eliminate()

    def _count(self, k: int, rows: Iterable[tuple]) -> bool:
        """Count the k-subsets of ``rows``; above pairs a new set needs all its subsets. True if any is held afterwards."""
        level, below = self.levels.setdefault(k, {}), self.levels.get(k - 1, {})
        for t in rows:
            if k > 2:
                alive = {x for s in combinations(t, 2) if s in self.levels[2] for x in s}
                t = tuple(x for x in t if x in alive)
            for s in combinations(t, k):
                if s in level:
                    level[s] += 1
                elif k <= 2 or all(s[:i] + s[i + 1 :] in below for i in range(k)):
                    level[s] = 1
        return bool(level)

    def _reduce(self, k: int) -> None:
        self.levels[k] = {s: v - 1 for s, v in self.levels[k].items() if v > 1}

    def _eliminate(self) -> None:
        self.trace.append((self.n, self.c + 1, len(self.levels[2]), len(self.buffer)))
        self.longest_buffer = max(self.longest_buffer, len(self.buffer))
        self.c += 1
        self._reduce(2)
        self.rate.fired()
        k = 3
        while self.levels.get(k - 1) and (self.max_k is None or k <= self.max_k):
            self._count(k, self.buffer)
            self._reduce(k)
            k += 1
        for deeper in [d for d in self.levels if d >= k]:
            self.levels[deeper] = {}
        self.buffer = []

    def flush(self, alone: bool = True) -> None:
        """Count the deeper levels on what arrived since the last elimination; nothing is eliminated.

        ``alone``: this miner answers for the whole stream, so a set is only new where its subsets can still be reported.
        Otherwise its counts will be added to those of other shards, where a set that is rare here may be frequent: sets up
        to what is left of the error budget are left out, and that is added to ``c``.
        """
        budget = max(0, int(self.limits.most_eliminations(self.n)) - self.c)
        least = self.limits.keep(self.n, self.c) if alone else budget + 1
        left_out = False
        k = 3
        while self.levels.get(k - 1) and (self.max_k is None or k <= self.max_k):
            kept = {s: v for s, v in self.levels[k - 1].items() if v >= least}
            left_out |= len(kept) < len(self.levels[k - 1])
            if not kept and not self.levels.get(k):
                break
            whole, self.levels[k - 1] = self.levels[k - 1], kept
            self._count(k, self.buffer)
            self.levels[k - 1] = whole
            k += 1
        if left_out and not alone:
            self.c += budget
        self.buffer = []

    def answer(self, exact_level1: bool = True) -> dict[tuple, int]:
        """Reported sets with their counts (lower bounds; singles exact)."""
        least = self.limits.keep(self.n, self.c) if self.bounded else 1
        out = {}
        for k, level in self.levels.items():
            own = self.limits.min_count(self.n) if k == 1 and exact_level1 and self.bounded else least
            out |= {s: v for s, v in level.items() if v >= max(own, 1)}
        return out


def eliminate_items(items: Iterable, limit: int) -> tuple[dict, int]:
    """Group elimination of single items: when ``limit`` different ones are held, each loses one. (counts, eliminations)."""
    held: dict = {}
    c = 0
    for x in items:
        if x in held:
            held[x] += 1
        else:
            held[x] = 1
            if len(held) >= limit:
                c += 1
                held = {k: v - 1 for k, v in held.items() if v > 1}
    return held, c


class Packed:
    """Baskets as numbers, in their order: ``lengths``, ``items`` one basket after the other (places in a dictionary), and
    the pairs of each basket as one number each, those of basket i from ``ends[i]`` to ``ends[i + 1]``."""

    def __init__(self, lengths: np.ndarray, items: np.ndarray):
        self.lengths, self.items = lengths.astype(np.int64), items.astype(np.int64)
        self.starts = np.concatenate(([0], np.cumsum(self.lengths)))
        self.ends = np.concatenate(([0], np.cumsum(self.lengths * (self.lengths - 1) // 2)))

    @cached_property
    def rows(self) -> list[tuple]:
        flat = self.items.tolist()
        return [tuple(flat[i:j]) for i, j in zip(self.starts.tolist(), self.starts[1:].tolist(), strict=False)]

    @cached_property
    def _counted(self) -> dict[int, Counter]:
        return {}

    def subsets(self, k: int) -> Counter:
        """How often each k-subset occurs."""
        if k not in self._counted:
            self._counted[k] = Counter(chain.from_iterable(combinations(t, k) for t in self.rows))
        return self._counted[k]

    def pairs(self) -> np.ndarray:
        out = np.empty(self.ends[-1], np.int64)
        for length in np.unique(self.lengths[self.lengths > 1]).tolist():
            rows = np.flatnonzero(self.lengths == length)
            own = self.items[self.starts[rows, None] + np.arange(length)]
            i, j = np.triu_indices(length, 1)
            out[self.ends[rows, None] + np.arange(pairs(length))] = own[:, i] << 32 | own[:, j]
        return out

    @cached_property
    def index(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(the different pairs in order, each pair's place among them, where it came before or -1)."""
        codes = self.pairs()
        order = np.argsort(codes, kind="stable")
        ordered = codes[order]
        fresh = np.concatenate(([True], ordered[1:] != ordered[:-1])) if len(codes) else np.empty(0, bool)
        ids, before = np.empty(len(codes), np.int32), np.full(len(codes), -1, np.int32)
        ids[order] = np.cumsum(fresh) - 1
        again = np.flatnonzero(~fresh)
        before[order[again]] = order[again - 1]
        return ordered[fresh], ids, before


class PairMiner:
    """Pair elimination on packed baskets: what ``EliminationMiner`` with ``max_k=2`` does to its pairs.

    How many pairs are held after each arrival up to the next elimination follows from where a pair came before, so a run
    of arrivals is counted at once. Held pairs, eliminations and peaks are those of one ``add`` for each basket.
    """

    def __init__(self, limits: Limits, txn_len: int | None = None, pair_rate: str = "weighted"):
        self.rate = PairRate(limits.per_elimination, "fixed" if txn_len is not None else pair_rate, txn_len)
        self.codes, self.counts = np.empty(0, np.int64), np.empty(0, np.int64)
        self.n = self.c = self.peak_pairs = self.since = self.longest = 0
        self.run = 64

    @property
    def longest_buffer(self) -> int:
        return max(self.longest, self.since)

    @property
    def held(self) -> dict[int, int]:
        return dict(zip(self.codes.tolist(), self.counts.tolist(), strict=True))

    def _over(self, held: np.ndarray, new: np.ndarray) -> np.ndarray:
        """``PairRate.over`` after each of the next arrivals: ``held`` pairs then, ``new`` pairs brought by then."""
        rate = self.rate
        if rate.mode == "fixed":
            return held >= rate.per_elimination * rate.value if rate.value else np.zeros(len(held), bool)
        seen, x = rate.n + np.arange(1, len(held) + 1), rate.x + new
        if rate.mode == "mean":
            return (held * seen >= rate.per_elimination * x) & (x > 0)
        return (held >= rate.per_elimination * -(-x // seen)) & (x > 0)

    def extend(self, part: Packed) -> None:
        if self.rate.mode == "fixed" and (wrong := part.lengths[part.lengths != self.rate.fixed]).size:
            raise ValueError(f"a transaction has {wrong[0]} items, not {self.rate.fixed}")
        (known, ids, before), n, ends, rate = part.index, len(part.lengths), part.ends, self.rate
        place = np.searchsorted(known, self.codes)
        inside = place < len(known)
        inside[inside] = known[place[inside]] == self.codes[inside]
        counts = np.zeros(len(known), np.int64)  # of this part's pairs; the other held ones lie beside
        held, far, far_counts = place[inside], self.codes[~inside], self.counts[~inside]
        counts[held] = self.counts[inside]
        i = 0
        while i < n:
            j = min(n, i + self.run)
            begin = int(ends[i])
            own = ids[begin : ends[j]]
            new = (before[begin : ends[j]] < begin) & (counts[own] == 0)
            brought = ends[i + 1 : j + 1] - begin
            size = len(held) + len(far) + np.concatenate(([0], np.cumsum(new)))[brought]
            over = self._over(size, brought)
            fires = bool(over.any())
            if fires:
                j = i + int(over.argmax()) + 1
            x = int(ends[j]) - begin
            np.add.at(counts, own[:x], 1)
            held = np.concatenate((held, own[:x][new[:x]]))
            self.n += j - i
            self.since += j - i
            rate.n += j - i
            rate.x += x
            self.peak_pairs = max(self.peak_pairs, int(size[j - i - 1]))
            if fires:
                self.c += 1
                counts[held] -= 1
                held = held[counts[held] > 0]
                far, far_counts = far[far_counts > 1], far_counts[far_counts > 1] - 1
                self.run = min(4096, self.since + self.since // 4 + 4)
                self.longest, self.since = max(self.longest, self.since), 0
                rate.fired()
            elif j < n:
                self.run = min(4096, self.run * 2)
            i = j
        self.codes, self.counts = np.concatenate((known[held], far)), np.concatenate((counts[held], far_counts))


class PartsMiner(EliminationMiner):
    """The same miner on parts of a stream that arrive again and again: a part's subsets are counted once, and added up
    wherever the part arrives and no elimination can come inside it, even if all its pairs were held at its start."""

    def __post_init__(self) -> None:
        super().__post_init__()
        self.whole: list[Packed] = []

    @property
    def waiting(self) -> int:
        """Transactions since the last elimination."""
        return len(self.buffer) + sum(len(p.lengths) for p in self.whole)

    def extend(self, part: Packed) -> None:
        rate, pair_counts = self.rate, part.subsets(2)
        new = len(self.levels[2]) + sum(s not in self.levels[2] for s in pair_counts)
        if rate.mode == "weighted" and not self.buffer and len(part.lengths):
            f = -(-(rate.x + part.ends[1:]) // (rate.n + np.arange(1, len(part.lengths) + 1)))
            # Before a transaction brings the first pair nothing is held and nothing fires.
            if new < self.limits.per_elimination * max(1, int(f.min())):
                for k in (1, 2):
                    level = self.levels[k]
                    for s, v in part.subsets(k).items():
                        level[s] = level.get(s, 0) + v
                self.n += len(part.lengths)
                rate.n += len(part.lengths)
                rate.x += int(part.ends[-1])
                self.peak_pairs = max(self.peak_pairs, new)
                self.whole.append(part)
                return
        self._spread()
        for t in part.rows:
            self.add(t)

    def _spread(self) -> None:
        if self.whole:
            self.buffer = [t for p in self.whole for t in p.rows] + self.buffer
            self.whole = []

    def _count(self, k: int, rows: Iterable[tuple]) -> bool:
        if k < 3 or not self.whole:
            return super()._count(k, rows)
        if k > 3 or self.levels.get(3):
            self._spread()
            return super()._count(k, self.buffer)
        sums: Counter = Counter()
        for p in self.whole:
            sums.update(p.subsets(3))
        below = self.levels[2]
        self.levels[3] = {s: v for s, v in sums.items() if all(s[:i] + s[i + 1 :] in below for i in range(3))}
        return bool(self.levels[3])

    def flush(self, alone: bool = True) -> None:
        self.longest_buffer = max(self.longest_buffer, self.waiting)
        super().flush(alone)
        self.whole = []
