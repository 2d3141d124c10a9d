"""Lossy segment counting of one shard in plain Python: a buffer of transactions, and a summary kept between segments."""

from __future__ import annotations

import pickle
from collections import Counter
from itertools import chain, combinations


class LossyMiner:
    """Segments of ``size`` transactions are buffered and then folded into the summary.

    A segment counts the sets that the summary holds and those over ``k`` in it. New ones enter with what they may have missed
    before; an entry whose count and possible loss are at most ``k`` for each segment so far goes. With ``on_disk`` the summary
    is written out between segments, as the method wants it where it doesn't fit beside the buffer.
    """

    def __init__(self, size: int, k: int, max_k: int | None = None, prune: bool = True, on_disk: bool = False, names: list | None = None):
        self.size, self.k, self.max_k, self.prune, self.on_disk = size, k, max_k, prune, on_disk
        self.names = names  # of items that are numbers
        self.buffer: list[tuple] = []
        self.held: dict[tuple, tuple[int, int]] = {}
        self.stored: bytes | None = None
        self.n = self.segments = 0
        self.peak_buffer = self.peak_entries = self.peak_counted = self.peak_stored = 0

    def add(self, items: tuple) -> None:
        self.n += 1
        self.buffer.append(items)
        if len(self.buffer) == self.size:
            self.fold()

    def extend(self, rows: list[tuple]) -> None:
        at = 0
        while at < len(rows):
            part = rows[at : at + self.size - len(self.buffer)]
            self.buffer += part
            self.n += len(part)
            at += len(part)
            if len(self.buffer) == self.size:
                self.fold()

    def _levels(self):
        """(sets, counts) of the segment, level by level: only sets whose subsets are all wanted are counted."""
        wanted: set[tuple] | None = None
        longest = max(map(len, self.buffer), default=0)
        for size in range(1, min(longest, self.max_k or longest) + 1):
            if wanted is None:
                rows = self.buffer
            else:
                rows = [tuple([x for x in t if x in useful]) for t in self.buffer]
            counts = Counter(chain.from_iterable(combinations(t, size) for t in rows))
            if size > 2:
                counts = {s: n for s, n in counts.items() if all(s[:i] + s[i + 1 :] in wanted for i in range(size))}
            wanted = {s for s, n in counts.items() if n > self.k or s in self.held}
            useful = {x for s in wanted for x in s}
            yield counts
            if not wanted:
                return

    def fold(self) -> None:
        """Take the buffered segment into the summary."""
        if not self.buffer:
            return
        if self.stored is not None:
            self.held, self.stored = pickle.loads(self.stored), None
        before = self.segments * self.k
        self.segments += 1
        counted = 0
        fresh: dict[tuple, tuple[int, int]] = {}
        for counts in self._levels():
            counted += len(counts)
            for s, n in counts.items():
                have = self.held.get(s)
                if have is not None:
                    fresh[s] = (have[0] + n, have[1])
                elif n > self.k:
                    fresh[s] = (n, before)
        self.peak_buffer = max(self.peak_buffer, sum(map(len, self.buffer)))
        self.peak_counted = max(self.peak_counted, counted)
        self.held.update(fresh)
        if self.prune:
            self.held = {s: v for s, v in self.held.items() if v[0] + v[1] > self.segments * self.k}
        self.peak_entries = max(self.peak_entries, len(self.held))
        self.buffer = []
        if self.on_disk:
            self.stored = pickle.dumps(self.held)
            named = self.held if self.names is None else {tuple([self.names[x] for x in s]): v for s, v in self.held.items()}
            self.peak_stored = max(self.peak_stored, len(self.stored) if named is self.held else len(pickle.dumps(named)))
            self.held = {}

    def close(self) -> None:
        """The last segment may be short; it may lose as much as a whole one."""
        self.fold()
        if self.stored is not None:
            self.held, self.stored = pickle.loads(self.stored), None
