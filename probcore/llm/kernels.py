"""Vector kernels over the bytes and words of Arrow string columns.

A record batch is cut into runs of whole texts of about CHUNK bytes; each run is
one flat byte array, and all steps are NumPy operations on it, so memory is
bounded by the chunk or the longest text and no step loops over characters.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa

CHUNK = 1 << 20
U = np.uint64
#: An odd base and its inverse modulo 2**64, for hashes of any stretch from two prefix sums.
BASE = 0x9E3779B97F4A7C15 | 1
INVERSE = pow(BASE, -1, 1 << 64)


def mix(x: np.ndarray) -> np.ndarray:
    """The finalizer of the splitmix64 generator: a bijection of 64-bit words."""
    x = x.astype(U, copy=True)
    x ^= x >> U(30)
    x *= U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x *= U(0x94D049BB133111EB)
    x ^= x >> U(31)
    return x


BYTE_CODE = mix(np.arange(1, 257, dtype=U))
IS_BLANK = np.zeros(256, bool)
IS_BLANK[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[ord("A"):ord("Z") + 1] += 32


@lru_cache(maxsize=2)
def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    up, down = np.full(n, BASE, U), np.full(n, INVERSE, U)
    up[0] = down[0] = 1
    return np.cumprod(up), np.cumprod(down)


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and its inverse, at least n of them; sizes are rounded up so that few tables are made."""
    return _powers(max(1 << 16, 1 << (max(1, n) - 1).bit_length()))


class Stretches:
    """Hashes of any stretch of a sequence of 64-bit codes."""

    def __init__(self, codes: np.ndarray):
        n = len(codes)
        up, self.down = powers(n + 1)
        self.sums = np.zeros(n + 1, U)
        np.cumsum(codes * up[:n], out=self.sums[1:])

    def hash(self, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
        return mix((self.sums[stop] - self.sums[start]) * self.down[start])


@dataclass
class Run:
    """Whole texts of one batch, rows first..first+len(starts)-1, as one byte array; text i is data[starts[i]:stops[i]]."""

    first: int
    data: np.ndarray
    starts: np.ndarray
    stops: np.ndarray

    def __len__(self) -> int:
        return len(self.starts)


def runs(column: pa.Array | pa.ChunkedArray, chunk: int = CHUNK) -> Iterator[Run]:
    """The texts of a string column, nulls as empty ones."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_string())
    if column.null_count:
        column = column.fill_null("")
    n = len(column)
    if not n:
        return
    _, offsets, data = column.buffers()
    ends = np.frombuffer(offsets, np.int64)[column.offset:column.offset + n + 1]
    whole = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    at = 0
    while at < n:
        to = max(at + 1, int(np.searchsorted(ends, ends[at] + chunk, "right")) - 1)
        base = ends[at]
        yield Run(at, whole[base:ends[to]], ends[at:to] - base, ends[at + 1:to + 1] - base)
        at = to


@dataclass
class Words:
    """Words of a run: byte spans, text of each (within the run), place within its text, and each text's first word and number."""

    begin: np.ndarray
    end: np.ndarray
    text: np.ndarray
    place: np.ndarray
    first: np.ndarray
    count: np.ndarray


def words_of(run: Run) -> Words:
    """Longest stretches without blanks, within each text."""
    solid = ~IS_BLANK[run.data]
    n = len(solid)
    edge = np.zeros(n + 1, bool)
    edge[run.starts] = True
    edge[run.stops] = True
    begins, ends = solid.copy(), solid.copy()
    if n:
        begins[1:] &= ~solid[:-1] | edge[1:n]
        ends[:-1] &= ~solid[1:] | edge[1:n]
    begin, end = np.flatnonzero(begins), np.flatnonzero(ends) + 1
    first = np.searchsorted(begin, run.starts)
    count = np.searchsorted(begin, run.stops) - first
    text = np.repeat(np.arange(len(run)), count)
    return Words(begin, end, text, np.arange(len(begin)) - np.repeat(first, count), first, count)


def word_codes(run: Run, words: Words, lower: bool = False) -> np.ndarray:
    data = LOWER[run.data] if lower else run.data
    return Stretches(BYTE_CODE[data]).hash(words.begin, words.end)


def window_hashes(codes: np.ndarray, words: Words, size: int) -> tuple[np.ndarray, np.ndarray]:
    """(index of first word, hash) of every window of `size` words inside one text."""
    left = np.repeat(words.count, words.count) - words.place
    at = np.flatnonzero(left >= size)
    return at, Stretches(codes).hash(at, at + size)


def signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)


def grouped(owner: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First index and length of each stretch of equal values."""
    if not len(owner):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    cut = np.flatnonzero(np.diff(owner)) + 1
    first = np.concatenate([[0], cut])
    return first, np.diff(np.concatenate([first, [len(owner)]]))
