"""Byte-level text kernels shared by the text operators.

A *slab* is a run of whole documents seen as one flat ``uint8`` buffer with offsets, a few MB at a time, so that
every kernel is a handful of numpy passes and memory does not depend on how many documents an Arrow batch holds.
Null texts are empty texts.  Words are maximal runs of bytes other than space and 0x09-0x0D, within one document.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field
from functools import cached_property

import numpy as np
import pyarrow as pa

U64 = np.uint64
SLAB_BYTES = 1 << 19

IS_SPACE = np.zeros(256, bool)
IS_SPACE[[0x20, *range(0x09, 0x0E)]] = True


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (the public splitmix64 constants); works on a copy."""
    x = x ^ (x >> U64(30))
    x *= U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


def eights(buf: np.ndarray, gram: int = 8) -> np.ndarray:
    """The ``gram`` (up to 8) bytes from each position as one integer."""
    if len(buf) < gram:
        return np.zeros(0, U64)
    if gram < 8:
        buf = np.concatenate([buf, np.zeros(8 - gram, np.uint8)])
    out = np.lib.stride_tricks.as_strided(buf, (len(buf) - 7, 8), (1, 1)).copy().view("<u8").reshape(-1)
    return out if gram == 8 else out & U64((1 << 8 * gram) - 1)


def span_hashes(padded: np.ndarray, start: np.ndarray, end: np.ndarray, seed: int) -> np.ndarray:
    """64-bit hashes of byte ranges; ``padded``: ``eights`` of the buffer with 8 bytes added.

    A range is cut into words of 8 bytes, each is mixed with a key of its place, and the sum is mixed with the length.  The mixing is not
    linear, so texts cannot be built to collide for every key as they can for polynomials modulo 2**64.
    """
    size = end - start
    n = (size + 7) >> 3
    key = mix(np.array([seed], U64) * U64(0x9E3779B97F4A7C15))
    if (n == 1).all():
        total = mix((padded[start] & _LOW[size]) ^ mix(key))
    else:
        first = np.cumsum(n) - n
        k = np.arange(int(n.sum())) - np.repeat(first, n)
        left = np.minimum(np.repeat(size, n) - 8 * k, 8)
        total = mix((padded[np.repeat(start, n) + 8 * k] & _LOW[left]) ^ mix(key + k.astype(U64)))
        total = np.add.reduceat(total, np.minimum(first, max(len(total) - 1, 0))) if len(total) else np.zeros(len(n), U64)
        total[n == 0] = 0
    return mix(total ^ (size.astype(U64) * U64(0x9E3779B97F4A7C15)))


_LOW = np.array([(1 << 8 * k) - 1 for k in range(9)], U64)


class RollingHash:
    """Polynomial prefix hash modulo 2**64 over the mixed ``gram``-byte words at every position: any substring's hash from two prefix values.

    The base is odd, hence invertible, so (H[e] - H[s]) * base**-s is the hash of the words that begin at s..e wherever they stand.  Words
    overlap and are mixed by a secret multiplier, so a byte changes up to ``gram`` terms by amounts without a pattern.
    """

    def __init__(self, seed: int):
        rng = np.random.Generator(np.random.PCG64(seed))
        self.factor = rng.integers(0, 1 << 63, dtype=np.uint64) * U64(2) + U64(1)
        self.base = int(rng.integers(1 << 40, 1 << 62)) * 4 + 3
        self.inverse = pow(self.base, -1, 1 << 64)
        self._up = self._down = np.ones(1, U64)

    def _powers(self, n: int) -> None:
        if len(self._up) <= n:
            size = max(n + 1, 2 * len(self._up), SLAB_BYTES)
            for name, base in (("_up", self.base), ("_down", self.inverse)):
                steps = np.full(size, base, U64)
                steps[0] = 1
                setattr(self, name, np.cumprod(steps, dtype=U64))

    def prefix(self, words: np.ndarray) -> np.ndarray:
        self._powers(len(words) + 1)
        out = np.empty(len(words) + 1, U64)
        out[0] = 0
        terms = (words + self.factor) * self.factor
        terms ^= terms >> U64(29)
        terms *= self._up[: len(words)]
        np.cumsum(terms, dtype=U64, out=out[1:])
        return out

    def spans(self, prefix: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Mixed hashes of the ranges; the length takes part."""
        return mix((prefix[end] - prefix[start]) * self._down[start] + (end - start).astype(U64) * U64(0x9E3779B97F4A7C15))


def give_back() -> None:
    """Returns freed memory to the system: workers live on after a task, beside others on the same executor."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):
        pass  # only the GNU C library has it


_HASHES: dict[int, RollingHash] = {}


def rolling(seed: int) -> RollingHash:
    if seed not in _HASHES:
        _HASHES[seed] = RollingHash(seed)
    return _HASHES[seed]


def combine(hashes: np.ndarray, width: int, seed: int) -> np.ndarray:
    """Order-sensitive hash of each ``width`` consecutive values (one result per start, len - width + 1 of them)."""
    n = len(hashes) - width + 1
    if n <= 0:
        return np.zeros(0, U64)
    odd = U64((0x9E3779B97F4A7C15 + 2 * seed * 0x632BE59BD9B4E019) % (1 << 64) | 1)
    out = hashes[:n].copy()
    for j in range(1, width):
        out *= odd
        out += hashes[j : j + n]
    return mix(out)


@dataclass
class Slab:
    """Whole documents laid end to end: document i is ``buf[off[i]:off[i+1]]``; ``row`` is its row in the batch."""

    buf: np.ndarray
    off: np.ndarray
    first_row: int
    cache: dict = field(default_factory=dict)

    def __len__(self) -> int:
        return len(self.off) - 1

    @cached_property
    def words(self) -> tuple[np.ndarray, np.ndarray]:
        """Start and end byte of every word."""
        if not len(self.buf):
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        inside = ~IS_SPACE[self.buf]
        edge = np.zeros(len(self.buf) + 1, bool)
        edge[self.off] = True
        start = inside.copy()
        start[1:] &= ~inside[:-1] | edge[1:-1]
        end = inside.copy()
        end[:-1] &= ~inside[1:] | edge[1:-1]
        return np.flatnonzero(start), np.flatnonzero(end) + 1

    @cached_property
    def word_bounds(self) -> np.ndarray:
        """Words of document i are ``word_bounds[i]:word_bounds[i+1]``."""
        return np.searchsorted(self.words[0], self.off)

    @cached_property
    def doc_of_word(self) -> np.ndarray:
        return np.repeat(np.arange(len(self)), np.diff(self.word_bounds))

    @cached_property
    def eights(self) -> np.ndarray:
        return eights(np.concatenate([self.buf, np.zeros(8, np.uint8)]))

    def word_hashes(self, seed: int) -> np.ndarray:
        if seed not in self.cache:
            self.cache[seed] = span_hashes(self.eights, *self.words, seed)
        return self.cache[seed]


def flat(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string or binary column; nulls are empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_binary())
    if column.null_count:
        column = column.fill_null(b"")
    _, offsets, data = column.buffers()
    off = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    buf = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return buf, off


def slabs(column: pa.Array, limit: int = SLAB_BYTES) -> Iterator[Slab]:
    """Cuts a text column into slabs of whole documents, about ``limit`` bytes each (one document at least)."""
    n = len(column)
    if not n:
        return
    buf, off = flat(column)
    i = 0
    while i < n:
        j = max(i + 1, int(np.searchsorted(off, off[i] + limit, side="right")) - 1)
        j = min(j, n)
        yield Slab(buf[off[i] : off[j]], off[i : j + 1] - off[i], i)
        i = j


def local_min(values: np.ndarray, window: int) -> np.ndarray:
    """Sliding minimum of ``window`` values, by doubling."""
    out, have = values, 1
    while have < window:
        step = min(have, window - have)
        out = np.minimum(out[: len(out) - step], out[step:])
        have += step
    return out


def pack(columns: dict[str, np.ndarray | pa.Array], schema: pa.Schema) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(columns[f.name], type=f.type) if not isinstance(columns[f.name], (pa.Array, pa.ChunkedArray)) else columns[f.name] for f in schema], schema=schema)


def gather(parts: Iterable[np.ndarray], dtype) -> np.ndarray:
    parts = list(parts)
    return np.concatenate(parts) if parts else np.zeros(0, dtype)
