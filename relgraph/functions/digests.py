"""md5 of ``prefix``, a number, ``|`` and a number, for arrays of numbers at once."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

try:
    from _md5 import md5
except ImportError:
    from hashlib import md5

#: Messages digested side by side; their words stay in a core's cache.
SIDE = 1 << 15
#: Longest text of one block: 64 bytes less the end mark and the length.
ONE_BLOCK = 55
SHIFTS = ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21))
SINES = [int(abs(np.sin(i + 1.0)) * 2**32) for i in range(64)]
START = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)
POWERS = np.array([10**k for k in range(1, 19)], np.int64)


def _words(prefix: bytes, first: np.ndarray, second: np.ndarray, n_first: int, n_second: int) -> list[int | np.ndarray]:
    """The 16 words of blocks whose numbers have so many digits; a word without digits is one int for all."""
    size = len(prefix) + n_first + 1 + n_second
    fixed = bytearray(64)
    fixed[: len(prefix)] = prefix
    fixed[len(prefix) + n_first] = ord("|")
    fixed[size] = 0x80
    fixed[56:] = (8 * size).to_bytes(8, "little")
    words: list[int | np.ndarray] = [int.from_bytes(fixed[4 * i : 4 * i + 4], "little") for i in range(16)]
    for x, begin, n in ((first, len(prefix), n_first), (second, len(prefix) + n_first + 1, n_second)):
        x = x.astype(np.uint32) if n < 10 else x.astype(np.uint64)
        for at in range(begin + n - 1, begin - 1, -1):
            rest = x // x.dtype.type(10)
            digit = (x - rest * x.dtype.type(10)).astype(np.uint32)
            digit += np.uint32(48)
            digit <<= np.uint32(8 * (at & 3))
            word = words[at >> 2]
            words[at >> 2] = digit | (np.uint32(word) if isinstance(word, int) else word)
            x = rest
    return words


def _head(words: list[int | np.ndarray], m: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """The four words of the digest after one block."""
    a, b, c, d = (np.full(m, x, np.uint32) for x in START)
    f, g = np.empty(m, np.uint32), np.empty(m, np.uint32)
    for i in range(64):
        turn = i // 16
        if turn == 0:
            np.bitwise_xor(c, d, f), np.bitwise_and(f, b, f), np.bitwise_xor(f, d, f)
            at = i
        elif turn == 1:
            np.bitwise_xor(b, c, f), np.bitwise_and(f, d, f), np.bitwise_xor(f, c, f)
            at = (5 * i + 1) % 16
        elif turn == 2:
            np.bitwise_xor(b, c, f), np.bitwise_xor(f, d, f)
            at = (3 * i + 5) % 16
        else:
            np.invert(d, f), np.bitwise_or(f, b, f), np.bitwise_xor(f, c, f)
            at = 7 * i % 16
        f += a
        if isinstance(words[at], int):
            f += np.uint32((words[at] + SINES[i]) & 0xFFFFFFFF)
        else:
            f += words[at]
            f += np.uint32(SINES[i])
        s = SHIFTS[turn][i % 4]
        np.right_shift(f, np.uint32(32 - s), g)
        f <<= np.uint32(s)
        f |= g
        f += b
        a, b, c, d, f = d, f, b, c, a
    return tuple(x + np.uint32(s) for x, s in zip((a, b, c, d), START))


def _lengths(x: np.ndarray) -> np.ndarray:
    """Digits of each number, 0 for what is negative."""
    return np.where(x < 0, 0, np.searchsorted(POWERS, x, "right") + 1).astype(np.int16)


def _alike(first: np.ndarray, second: np.ndarray) -> Iterator[tuple[int, int, np.ndarray]]:
    kind = _lengths(first) * np.int16(20) + _lengths(second)
    for k in np.flatnonzero(np.bincount(kind)).tolist():
        yield *divmod(k, 20), np.flatnonzero(kind == k)


def pair_digests(prefix: bytes, first: np.ndarray, second: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """High and low 64 bits of md5(prefix first|second), the numbers as decimals."""
    high, low = np.empty(len(first), np.uint64), np.empty(len(first), np.uint64)
    for n_first, n_second, here in _alike(first, second):
        if not n_first or not n_second or len(prefix) + n_first + 1 + n_second > ONE_BLOCK:
            pairs = zip(first[here].tolist(), second[here].tolist())
            both = np.frombuffer(b"".join([md5(prefix + b"%d|%d" % pair).digest() for pair in pairs]), ">u8")
            high[here], low[here] = both[::2], both[1::2]
            continue
        for begin in range(0, len(here), SIDE):
            at = here[begin : begin + SIDE]
            a, b, c, d = (x.byteswap().astype(np.uint64) for x in _head(_words(prefix, first[at], second[at], n_first, n_second), len(at)))
            high[at], low[at] = a << np.uint64(32) | b, c << np.uint64(32) | d
    return high, low
