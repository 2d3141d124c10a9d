"""Whole texts as flat numpy arrays: words, word hashes and rolling hashes over Arrow batches.

All arithmetic is modulo 2**64. A batch is handled at once; nothing here loops over words in Python.
"""

from __future__ import annotations

import contextlib
import ctypes

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401

_SPACE = np.zeros(256, dtype=bool)
_SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
_BASE, _STEP = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93)
_BYTE = np.random.default_rng(20240131).integers(1, 2**63, 256, dtype=np.int64).astype(np.uint64) * np.uint64(2) + np.uint64(1)
_FEW = 1 << 16
_POWERS: dict[int, tuple[np.ndarray, np.ndarray]] = {}
#: Bytes or words whose hashes are made at once.
SLICE = 1 << 15


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection on 64 bits that spreads every bit."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _tables(base: int) -> tuple[np.ndarray, np.ndarray]:
    """The first 2**16 powers of an odd base and of its inverse."""
    have = _POWERS.get(base)
    if have is None:
        both = []
        for b in (base, pow(base, -1, 1 << 64)):
            x = np.full(_FEW, b, dtype=np.uint64)
            x[0] = 1
            both.append(np.multiply.accumulate(x))
        have = _POWERS[base] = (both[0], both[1])
    return have


def _power(base: int, small: np.ndarray, at: np.ndarray) -> np.ndarray:
    """base**at from the table of its small powers; what is kept doesn't grow with ``at``."""
    if not len(at) or at[-1] < _FEW:  # places come in rising order
        return small[at]
    step = pow(base, _FEW, 1 << 64)
    large = np.array([pow(step, i, 1 << 64) for i in range(int(at[-1]) // _FEW + 1)], dtype=np.uint64)
    return small[at & (_FEW - 1)] * large[at >> 16]


def sequence_hashes(items: np.ndarray, base: np.uint64, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Hash of each items[start:end] before mixing, equal for equal sequences; ``starts`` rise."""
    up, down = _tables(int(base))
    n = len(items)
    total = np.zeros(n + 1, dtype=np.uint64)
    np.cumsum(items * (up[:n] if n <= _FEW else _power(int(base), up, np.arange(n))), out=total[1:])
    return (total[ends] - total[starts]) * _power(pow(int(base), -1, 1 << 64), down, starts)


def flat(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a text column; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_string()).fill_null("")
    n = len(column)
    _, offsets, data = column.buffers()
    off = np.frombuffer(offsets, dtype=np.int64)[column.offset : column.offset + n + 1] if n else np.zeros(1, dtype=np.int64)
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, dtype=np.uint8)
    return raw[off[0] : off[-1]], off - off[0]


def words(raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start byte, end byte, first word of each text and the total). A word ends at white space or at its text's end."""
    inside = ~_SPACE[raw]
    cuts = np.zeros(len(raw) + 1, dtype=bool)
    cuts[off] = True
    before = np.empty(len(raw), dtype=bool)
    before[:1] = False
    before[1:] = inside[:-1]
    starts = np.flatnonzero(inside & (~before | cuts[:-1]))
    after = np.empty(len(raw), dtype=bool)
    after[-1:] = False
    after[:-1] = inside[1:]
    ends = np.flatnonzero(inside & (~after | cuts[1:])) + 1
    return starts, ends, np.searchsorted(starts, off)


def hashes(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hash of each byte range, equal for equal bytes; ranges rise and don't overlap, and are read some at a time."""
    out = np.empty(len(starts), dtype=np.uint64)
    at = 0
    while at < len(starts):
        low = starts[at]
        to = max(at + 1, int(np.searchsorted(ends, low + SLICE, side="right")))
        a, z = starts[at:to] - low, ends[at:to] - low
        got = sequence_hashes(_BYTE[raw[low : ends[to - 1]]], _BASE, a, z)
        out[at:to] = mix(got + (z - a).astype(np.uint64) * _STEP)
        at = to
    return out


def rolling(items: np.ndarray, k: int) -> np.ndarray:
    """Hash of each k consecutive items; entry i covers items[i:i+k]. Crossing texts is the caller's business."""
    n = len(items) - k + 1
    if n < 1:
        return np.zeros(0, dtype=np.uint64)
    out = np.empty(n, dtype=np.uint64)
    for at in range(0, n, SLICE):
        starts = np.arange(min(SLICE, n - at))
        out[at : at + SLICE] = mix(sequence_hashes(items[at : at + SLICE + k - 1], _STEP, starts, starts + k))
    return out


def sliding_min(x: np.ndarray, w: int) -> np.ndarray:
    """min(x[i:i+w]) for every full window, by doubling."""
    if len(x) < w:
        return x[:0]
    have, m = 1, x
    while have * 2 <= w:
        m = np.minimum(m[:-have], m[have:])
        have *= 2
    if have < w:
        m = np.minimum(m[: len(x) - w + 1], m[w - have : w - have + len(x) - w + 1])
    return m


def owners(first: np.ndarray) -> np.ndarray:
    """Text number of each word, from ``first`` (its length is the number of texts and one)."""
    return np.repeat(np.arange(len(first) - 1), np.diff(first))


def give_back() -> None:
    """Hand memory that a task no longer uses back to the system; Python workers live on between tasks."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # other C libraries have no such call
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def pieces(batches, text: int, max_bytes: int = 256_000):
    """Slices of record batches whose text column (by position) holds about ``max_bytes`` at most; a longer text comes alone.

    When they end, memory is given back.
    """
    for batch in batches:
        if not batch.num_rows:
            continue
        size = np.cumsum(np.nan_to_num(np.asarray(pa.compute.binary_length(batch.column(text)).to_numpy(zero_copy_only=False), dtype=np.float64)))
        at = 0
        while at < batch.num_rows:
            base = size[at - 1] if at else 0
            to = max(at + 1, int(np.searchsorted(size, base + max_bytes, side="right")))
            yield batch.slice(at, to - at)
            at = to
    give_back()
