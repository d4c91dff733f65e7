"""Vectorised helpers over Arrow text: no Python string is made for a word."""

from __future__ import annotations

import ctypes

import numpy as np
import pyarrow as pa

_U = np.uint64
_BASE = 0x9E3779B97F4A7C15 | 1
_BASE_INV = pow(_BASE, -1, 1 << 64)


def null_safe_texts(col: pa.Array) -> list[str]:
    """Texts as Python strings, null as empty."""
    return ["" if t is None else t for t in col.to_pylist()]


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit reaches every output bit."""
    x = x.astype(_U, copy=True)
    x ^= x >> _U(30)
    x *= _U(0xBF58476D1CE4E5B9)
    x ^= x >> _U(27)
    x *= _U(0x94D049BB133111EB)
    x ^= x >> _U(31)
    return x


#: A 64-bit value for each byte, so that hashes do not follow the byte's own value.
BYTE_VALUES = mix(np.arange(1, 257, dtype=_U) * _U(0x9E3779B97F4A7C15))
IS_SPACE = np.zeros(256, bool)
IS_SPACE[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

_powers: dict[int, np.ndarray] = {}


def released(batches):
    """The batches of a pass; at its end the worker, which later passes use again, gives freed memory back to the system."""
    try:
        yield from batches
    finally:
        pa.default_memory_pool().release_unused()
        try:
            ctypes.CDLL(None).malloc_trim(0)
        except (AttributeError, OSError):  # another C library: memory stays with the worker
            pass


def powers(base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64."""
    have = _powers.get(base)
    if have is None or len(have) < n:
        have = np.full(max(n, 1 << 16), _U(base))
        have[0] = 1
        np.multiply.accumulate(have, out=have)
        if len(have) <= 1 << 21:
            _powers[base] = have
    return have[:n]


def utf8(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string column; nulls are empty."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    if not pa.types.is_large_string(col.type):
        col = col.cast(pa.large_string())
    if col.null_count:
        col = col.fill_null("")
    n = len(col)
    _, off, data = col.buffers()
    if n == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    off = np.frombuffer(off, np.int64)[col.offset : col.offset + n + 1]
    raw = np.frombuffer(data, np.uint8)[off[0] : off[-1]] if data is not None and data.size else np.zeros(0, np.uint8)
    return raw, off - off[0]


def blocks(offsets: np.ndarray, most: int = 1_000_000):
    """Row ranges of at most some MB of text each; one longer text is a range of its own."""
    n, start = len(offsets) - 1, 0
    while start < n:
        end = int(np.searchsorted(offsets, offsets[start] + most, "right")) - 1
        end = min(n, max(end, start + 1))
        yield start, end
        start = end


class Words:
    """The words ([^\\x20\\x09-\\x0D]+) of a run of texts, with a 64-bit hash each.

    start, end: byte ranges. hash: by content. first: index of the first word of each text, with the total appended.
    """

    def __init__(self, raw: np.ndarray, offsets: np.ndarray, lower: bool = False):
        offsets = offsets - offsets[0]
        space = IS_SPACE[raw]
        n = len(raw)
        edge = np.ones(n, bool)  # a word starts here if it is no space
        edge[1:] = space[:-1]
        inner = offsets[:-1][offsets[:-1] < n]
        edge[inner] = True
        self.start = np.flatnonzero(edge & ~space)
        stop = np.ones(n, bool)
        stop[:-1] = space[1:]
        last = offsets[1:] - 1
        stop[last[(last >= 0) & (offsets[1:] > offsets[:-1])]] = True
        self.end = np.flatnonzero(stop & ~space) + 1
        self.first = np.searchsorted(self.start, offsets)
        if n:
            values = BYTE_VALUES[LOWER] if lower else BYTE_VALUES
            h = np.zeros(n + 1, _U)
            np.cumsum(values[raw] * powers(_BASE, n), out=h[1:])
            self.hash = mix((h[self.end] - h[self.start]) * powers(_BASE_INV, n)[self.start])
        else:
            self.hash = np.zeros(0, _U)

    def rows(self) -> np.ndarray:
        """The text that each word belongs to."""
        return np.repeat(np.arange(len(self.first) - 1), np.diff(self.first))


def window_hashes(word_hash: np.ndarray, k: int) -> np.ndarray:
    """A hash of each k consecutive words; entry i covers words i..i+k-1. Windows over a border of texts are for the caller to leave out."""
    n = len(word_hash) - k + 1
    if n <= 0:
        return np.zeros(0, _U)
    out = np.zeros(n, _U)
    m = _U(0xD6E8FEB86659FD93)
    for j in range(k):
        out *= m
        out += word_hash[j : j + n]
    return mix(out)
