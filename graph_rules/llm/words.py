"""Vectorised word, line and shingle hashing over Arrow string columns.

A word is a run of bytes outside ``[\\x20\\x09-\\x0D]``; these bytes are ASCII, so word borders
can be found on UTF-8 bytes.  A word's hash is a polynomial over a table of random 64-bit values,
read off a running sum, so the cost is a few array operations a byte and no Python object a word.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

CHUNK_BYTES = 1 << 19  # a chunk takes about a hundred times its bytes while it is counted
_trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc only
_U = np.uint64
_BASE = 0x9E3779B97F4A7C15 | 1
_rng = np.random.default_rng(20240607)
_TABLE = _rng.integers(1, 2**63, 256, dtype=np.uint64) * _U(2) + _U(1)
_LOWER = _TABLE.copy()
_LOWER[65:91] = _TABLE[97:123]
_STEPS = _rng.integers(1, 2**63, 64, dtype=np.uint64) * _U(2) + _U(1)
SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True
_powers: tuple[np.ndarray, np.ndarray] = (np.ones(1, _U), np.ones(1, _U))


def _pow(n: int) -> tuple[np.ndarray, np.ndarray]:
    global _powers
    if len(_powers[0]) < n:
        size = max(n, CHUNK_BYTES + 1)
        inverse = pow(_BASE, -1, 2**64)
        pair = []
        for base in (_BASE, inverse):
            x = np.full(size, base, _U)
            x[0] = 1
            pair.append(np.cumprod(x, dtype=_U))
        if size > 8 * CHUNK_BYTES:  # one huge text: do not keep its tables
            return pair[0], pair[1]
        _powers = (pair[0], pair[1])
    return _powers


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (bijective)."""
    x = x ^ (x >> _U(30))
    x = x * _U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> _U(27))
    x = x * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


class Chunk:
    """Some whole texts: their bytes and where each begins."""

    def __init__(self, lo: int, data: np.ndarray, offsets: np.ndarray):
        self.lo, self.data, self.offsets = lo, data, offsets
        self.n = len(offsets) - 1

    def words(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(start, end, text number) of every word."""
        solid = ~SPACE[self.data]
        n = len(solid)
        edge = np.zeros(n + 1, bool)
        edge[self.offsets] = True
        before = np.empty(n, bool)
        after = np.empty(n, bool)
        if n:
            before[0], before[1:] = False, solid[:-1]
            after[-1], after[:-1] = False, solid[1:]
        start = np.flatnonzero(solid & (~before | edge[:-1]))
        end = np.flatnonzero(solid & (~after | edge[1:])) + 1
        return start, end, np.searchsorted(self.offsets, start, "right") - 1

    def running(self, lower: bool) -> np.ndarray:
        power, _ = _pow(len(self.data) + 1)
        out = np.zeros(len(self.data) + 1, _U)
        np.cumsum((_LOWER if lower else _TABLE)[self.data] * power[: len(self.data)], out=out[1:])
        return out

    def hashes(self, running: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Hash of each byte run [start, end)."""
        _, inverse = _pow(len(self.data) + 1)
        return mix((running[end] - running[start]) * inverse[start] + (end - start).astype(_U) * _STEPS[63])


def chunks(column: pa.Array | pa.ChunkedArray, size: int = CHUNK_BYTES) -> Iterator[Chunk]:
    """Whole texts (null: empty) in groups of about ``size`` bytes."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column.cast(pa.large_string()), "")
    if not len(column):
        return
    buffers = column.buffers()
    at = np.frombuffer(buffers[1], np.int64, len(column) + 1, column.offset * 8)
    data = np.frombuffer(buffers[2], np.uint8) if buffers[2] is not None and buffers[2].size else np.zeros(0, np.uint8)
    lo = 0
    while lo < len(column):
        hi = max(lo + 1, int(np.searchsorted(at, at[lo] + size, "right")) - 1)
        yield Chunk(lo, data[at[lo]: at[hi]], at[lo: hi + 1] - at[lo])
        lo = hi
    give_back()


def give_back() -> None:
    """Returns to the system what a batch of texts took and freed, so that idle workers hold little beside the executor's heap."""
    pa.default_memory_pool().release_unused()
    if _trim is not None:
        _trim(0)


def shingle_hashes(words: np.ndarray, width: int) -> np.ndarray:
    """Hash of each run of ``width`` words (input: word hashes of one or more texts in a row)."""
    n = len(words) - width + 1
    if n <= 0:
        return np.zeros(0, _U)
    out = np.zeros(n, _U)
    for j in range(width):
        out += words[j: j + n] * _STEPS[j]
    return mix(out + _U(width))


def shingle_sets(chunk: Chunk, width: int = 5) -> Iterator[tuple[int, np.ndarray]]:
    """(row number, sorted distinct shingle hashes) of each text, ASCII lower-cased.

    Fewer words than ``width``: the whole sequence is one shingle; no words: an empty set.
    """
    start, end, _ = chunk.words()
    words = chunk.hashes(chunk.running(True), start, end)
    cut = np.searchsorted(start, chunk.offsets)
    every = shingle_hashes(words, width)
    for i in range(chunk.n):
        a, b = int(cut[i]), int(cut[i + 1])
        if b - a >= width:
            yield chunk.lo + i, np.unique(every[a: b - width + 1])
        elif b > a:
            yield chunk.lo + i, shingle_hashes(words[a:b], b - a)
        else:
            yield chunk.lo + i, np.zeros(0, _U)
