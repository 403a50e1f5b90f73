"""Vectorised tokenising and hashing of Arrow text columns.

Words are maximal runs of bytes other than 0x20 and 0x09-0x0D.  All functions
work on the UTF-8 bytes of many texts at once, in slices of bounded size, so that
a batch costs a few numpy passes and no Python step per word.
"""

from __future__ import annotations

import ctypes
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

SLICE = 1 << 20
_RNG = np.random.Generator(np.random.PCG64(20240607))
_BYTE = _RNG.integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BYTE_FOLDED = _BYTE.copy()
_BYTE_FOLDED[65:91] = _BYTE[97:123]
_SPACE = np.zeros(256, bool)
_SPACE[[32, 9, 10, 11, 12, 13]] = True
_BASE = np.uint64(0x9E3779B97F4A7C15)
_STEP = np.uint64(0xD6E8FEB86659FD93)
_powers: dict[str, np.ndarray] = {}


def _power(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse modulo 2**64."""
    if len(_powers.get("up", ())) <= n:
        inverse = np.uint64(pow(int(_BASE), -1, 2**64))
        for name, b in (("up", _BASE), ("down", inverse)):
            x = np.full(max(n + 1, 2 * SLICE), b, np.uint64)
            x[0] = 1
            _powers[name] = np.cumprod(x, dtype=np.uint64)
    return _powers["up"], _powers["down"]


def mix(h: np.ndarray) -> np.ndarray:
    """Avalanche of 64-bit values (a bijection)."""
    h = h ^ (h >> np.uint64(33))
    h = h * np.uint64(0xFF51AFD7ED558CCD)
    h ^= h >> np.uint64(33)
    h *= np.uint64(0xC4CEB9FE1A85EC53)
    h ^= h >> np.uint64(33)
    return h


@dataclass
class Words:
    """Words of a batch: hash, owning text, byte bounds in ``data``; ``first[i]:first[i+1]`` are text i's words."""

    data: np.ndarray
    start: np.ndarray
    end: np.ndarray
    first: np.ndarray
    hash: np.ndarray

    @property
    def text(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.first) - 1), np.diff(self.first))


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes and n+1 offsets of a string column; null is empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_string()).fill_null("")
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1] if offsets else np.zeros(1, np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[at[0] : at[-1]], at - at[0]


def words(data: np.ndarray, offsets: np.ndarray, fold: bool) -> Words:
    """All words of all texts, hashed; ``fold`` lower-cases A-Z."""
    n = len(data)
    solid = ~_SPACE[data]
    edge = np.zeros(n + 1, bool)
    edge[offsets] = True
    before = np.ones(n, bool)
    before[1:] = ~solid[:-1]
    start = np.flatnonzero(solid & (before | edge[:n]))
    after = np.ones(n, bool)
    after[:-1] = ~solid[1:]
    end = np.flatnonzero(solid & (after | edge[1:])) + 1
    first = np.searchsorted(start, offsets)
    table = _BYTE_FOLDED if fold else _BYTE
    out = np.empty(len(start), np.uint64)
    i = 0
    while i < len(start):
        j = max(i + 1, int(np.searchsorted(end, start[i] + SLICE)))
        a, b = start[i], end[j - 1]
        up, down = _power(int(b - a))
        run = np.zeros(b - a + 1, np.uint64)
        np.cumsum(table[data[a:b]] * up[: b - a], out=run[1:])
        s = start[i:j] - a
        out[i:j] = (run[end[i:j] - a] - run[s]) * down[s]
        i = j
    return Words(data, start, end, first, mix(out))


def grams(w: Words, k: int, hashes: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of every k-word sequence and the index of its first word; none crosses a text."""
    h = w.hash if hashes is None else hashes
    n = len(h) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    total = h[:n].copy()
    for j in range(1, k):
        total *= _STEP
        total += h[j : j + n]
    last = np.repeat(w.first[1:], np.diff(w.first))  # end of the owning text, by word
    at = np.flatnonzero(np.arange(n) + k <= last[:n])
    return mix(total[at]), at


def gram_sets(w: Words, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct k-word shingles of each text: values and n+1 bounds.

    A text with 1 to k-1 words has its whole word sequence as its only shingle; one
    without words has none.
    """
    value, at = grams(w, k)
    lengths = np.diff(w.first)
    owner = np.searchsorted(w.first, at, side="right") - 1
    short = np.flatnonzero((lengths > 0) & (lengths < k))
    if len(short):
        extra = np.empty(len(short), np.uint64)
        for x, i in enumerate(short):
            total = np.uint64(lengths[i])
            with np.errstate(over="ignore"):
                for h in w.hash[w.first[i] : w.first[i + 1]]:
                    total = total * _STEP + h
            extra[x] = total
        value, owner = np.concatenate([value, mix(extra)]), np.concatenate([owner, short])
        order = np.argsort(owner, kind="stable")
        value, owner = value[order], owner[order]
    bounds = np.searchsorted(owner, np.arange(len(lengths) + 1))
    sets, size = [], np.zeros(len(lengths) + 1, np.int64)
    for i in range(len(lengths)):
        sets.append(np.unique(value[bounds[i] : bounds[i + 1]]))
        size[i + 1] = len(sets[-1])
    return (np.concatenate(sets) if sets else np.zeros(0, np.uint64)), np.cumsum(size)


def slices(batch: pa.RecordBatch, column: str = "text", limit: int = 4 * SLICE):
    """Row ranges of a batch with at most ``limit`` bytes of text each (one row at least)."""
    _, offsets = text_bytes(batch.column(column))
    i, n = 0, batch.num_rows
    while i < n:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + limit, side="right")) - 1)
        yield batch.slice(i, j - i)
        i = j


def release() -> None:
    """Give freed memory back to the system: workers live on and share a machine with their executor."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)
