"""Texts of Arrow batches as byte arrays, and hashes of byte spans by prefix sums."""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa

U = np.uint64


def trimmed(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """run, after which the worker gives its free memory back: workers wait for later stages, and allocators keep it."""
    def runs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            pa.default_memory_pool().release_unused()
            if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):  # glibc's only
                trim(0)
    return runs


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective mix of 64 bits."""
    with np.errstate(over="ignore"):
        x = x ^ (x >> U(30))
        x *= U(0xBF58476D1CE4E5B9)
        x ^= x >> U(27)
        x *= U(0x94D049BB133111EB)
        x ^= x >> U(31)
        return x


BASE = U(0x9E3779B97F4A7C15 | 5)
BASE_INVERSE = U(pow(int(BASE), -1, 1 << 64))
BYTE_CODE = mixed(np.arange(1, 257, dtype=U) * U(0xD1342543DE82EF95))


class Spans:
    """64-bit polynomial hashes of any span of a byte array in constant time each."""

    up = down = np.ones(1, U)

    def __init__(self, codes: np.ndarray):
        n = codes.size
        if Spans.up.size < n + 1:
            with np.errstate(over="ignore"):
                size = max(1 << 20, 1 << (n + 1).bit_length())
                Spans.up = np.cumprod(np.concatenate([np.ones(1, U), np.full(size, BASE, U)]), dtype=U)
                Spans.down = np.cumprod(np.concatenate([np.ones(1, U), np.full(size, BASE_INVERSE, U)]), dtype=U)
        self.sums = np.zeros(n + 1, U)
        with np.errstate(over="ignore"):
            np.cumsum(codes * Spans.up[:n], out=self.sums[1:])

    def hash(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            return mixed((self.sums[end] - self.sums[start]) * Spans.down[start])

    def slide(self, width: int) -> np.ndarray:
        """Hashes of all spans of one width."""
        with np.errstate(over="ignore"):
            m = self.sums.size - width
            return mixed((self.sums[width:] - self.sums[:m]) * Spans.down[:m])


def utf8(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a string column without nulls, and its offsets (one more than rows, from 0)."""
    n = len(column)
    kind = np.int64 if pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type) else np.int32
    _, offsets, data = column.buffers()
    if n == 0 or offsets is None:
        return np.zeros(0, np.uint8), np.zeros(n + 1, np.int64)
    at = np.frombuffer(offsets, kind)[column.offset : column.offset + n + 1].astype(np.int64)
    bytes_ = np.frombuffer(data, np.uint8)[at[0] : at[-1]] if data is not None else np.zeros(0, np.uint8)
    return bytes_, at - at[0]


def groups_of(offsets: np.ndarray, most: int) -> Iterator[tuple[int, int]]:
    """Runs of rows [a, b) of at most so many bytes, or of one row."""
    a, n = 0, offsets.size - 1
    while a < n:
        b = max(a + 1, int(np.searchsorted(offsets, offsets[a] + most, "right")) - 1)
        yield a, b
        a = b


#: True for bytes of words that are runs of anything but ASCII white space; for words of letters, digits and others.
NOT_SPACE = np.ones(256, bool)
NOT_SPACE[[32, *range(9, 14)]] = False
LETTERS = np.zeros(256, bool)
LETTERS[[*range(65, 91), *range(97, 123), *range(128, 256)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def words(data: np.ndarray, offsets: np.ndarray, member: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end of each word, none across rows, and the number of words before each row (one more than rows)."""
    inside = member[data]
    first, last = inside.copy(), inside.copy()
    first[1:] &= ~inside[:-1]
    last[:-1] &= ~inside[1:]
    edges = offsets[1:-1]
    edges = edges[(edges > 0) & (edges < data.size)]
    first[edges] = inside[edges]
    last[edges - 1] = inside[edges - 1]
    starts, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A hash of each span of bytes: its 8-byte digits, each mixed with a key of its place, are added up.

    Unlike a polynomial modulo 2^64 this has no short pairs of texts that collide whatever the base is."""
    if not starts.size:
        return np.zeros(0, U)
    view = np.ndarray((data.size,), "<u8", np.concatenate([data, np.zeros(8, np.uint8)]), strides=(1,))
    lens = ends - starts
    n = (lens + 7) >> 3
    first = np.cumsum(n) - n
    place = np.arange(first[-1] + n[-1]) - np.repeat(first, n)
    left = np.minimum(np.repeat(lens, n) - 8 * place, 8).astype(U)
    with np.errstate(over="ignore"):
        digit = view[np.repeat(starts, n) + 8 * place] & (U(0xFFFFFFFFFFFFFFFF) >> (U(64) - U(8) * left))
        keyed = mixed(digit ^ mixed((place.astype(U) + U(1)) * BASE))
        return mixed(np.add.reduceat(keyed, first) + lens.astype(U) * U(0xD6E8FEB86659FD93))
