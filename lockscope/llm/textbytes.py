"""Vectorised scans over the UTF-8 buffer of an Arrow string column.

Every function works on one *chunk*: the bytes of some whole documents laid end to end plus their offsets.
Nothing here loops over characters, words or documents in Python.

Hashes are polynomials modulo 2**64 over a random byte table, finished by a bit mixer. Prefix sums make the hash of
any byte or word range one subtraction and one multiplication.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U64 = np.uint64
CHUNK_BYTES = 1 << 20

_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)
_rng = np.random.Generator(np.random.PCG64(20240229))
BYTE_CODE = _rng.integers(1, 1 << 63, 256, dtype=np.uint64) * U64(2) + U64(1)
BYTE_CODE_2 = _rng.integers(1, 1 << 63, 256, dtype=np.uint64) * U64(2) + U64(1)
_powers: dict[int, np.ndarray] = {}


def _series(base: int, n: int) -> np.ndarray:
    """1, base, base**2, ... modulo 2**64, at least n of them; grown when a longer chunk needs it."""
    have = _powers.get(base)
    if have is None or len(have) < n:
        step = np.full(max(n, CHUNK_BYTES + 4096), base, dtype=np.uint64)
        step[0] = 1
        have = _powers[base] = np.cumprod(step, dtype=np.uint64)
    return have


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser: every input bit reaches every output bit."""
    x = x ^ (x >> U64(33))
    x = x * U64(0xFF51AFD7ED558CCD)
    x ^= x >> U64(33)
    x = x * U64(0xC4CEB9FE1A85EC53)
    x ^= x >> U64(33)
    return x


class RangeHash:
    """Hash of values[i:j] for arbitrary i < j, independent of i."""

    def __init__(self, values: np.ndarray):
        n = len(values)
        self.inverse = _series(_INVERSE, n + 1)
        self.prefix = np.zeros(n + 1, dtype=np.uint64)
        np.cumsum(values * _series(_BASE, n + 1)[:n], dtype=np.uint64, out=self.prefix[1:])

    def raw(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return (self.prefix[end] - self.prefix[start]) * self.inverse[start]

    def fixed(self, n: int) -> np.ndarray:
        """Hash of every window of n values, unmixed."""
        m = len(self.prefix) - n
        if m <= 0:
            return np.zeros(0, dtype=np.uint64)
        return (self.prefix[n:] - self.prefix[:m]) * self.inverse[:m]


def chunks(batch: pa.RecordBatch, column: str, limit: int = CHUNK_BYTES) -> Iterator[tuple[slice, np.ndarray, np.ndarray]]:
    """Cut a batch into runs of whole rows of at most limit bytes (a longer row is a run of its own).

    Yields (row slice, bytes, offsets); offsets start at 0. A null row has no bytes.
    """
    array = batch.column(column)
    if isinstance(array, pa.ChunkedArray):
        array = array.combine_chunks()
    array = array.cast(pa.large_binary())
    if array.null_count:
        array = array.fill_null(b"")
    n = len(array)
    if not n:
        return
    offsets = np.frombuffer(array.buffers()[1], dtype=np.int64)[array.offset : array.offset + n + 1]
    data = array.buffers()[2]
    data = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, dtype=np.uint8)
    first = 0
    while first < n:
        last = int(np.searchsorted(offsets, offsets[first] + limit, side="right")) - 1
        last = min(n, max(last, first + 1))
        lo, hi = int(offsets[first]), int(offsets[last])
        yield slice(first, last), data[lo:hi], offsets[first : last + 1] - lo
        first = last


def spans_of(member: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Maximal runs of true bytes that do not cross a row: (starts, ends)."""
    n = len(member)
    if not n:
        return np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
    edge = np.zeros(n + 1, dtype=bool)
    edge[offsets] = True
    before = np.zeros(n, dtype=bool)
    before[1:] = member[:-1]
    starts = np.flatnonzero(member & (~before | edge[:n]))
    after = np.zeros(n, dtype=bool)
    after[:-1] = member[1:]
    ends = np.flatnonzero(member & (~after | edge[1:])) + 1
    return starts, ends


SPACE = np.zeros(256, dtype=bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True
NON_SPACE = ~SPACE
ALNUM = np.zeros(256, dtype=bool)
ALNUM[[*range(0x30, 0x3A), *range(0x41, 0x5B), *range(0x61, 0x7B), *range(0x80, 0x100)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[0x41:0x5B] += 32


class Words:
    """The words of a chunk: byte ranges, owning rows, hashes."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray, member: np.ndarray = NON_SPACE, lower: bool = False, second: bool = False):
        self.start, self.end = spans_of(member[data], offsets)
        #: words of row r are numbered row_first[r] to row_first[r + 1]
        self.row_first = np.searchsorted(self.start, offsets)
        self.counts = np.diff(self.row_first)
        self.row = np.repeat(np.arange(len(offsets) - 1), self.counts)
        code = BYTE_CODE[LOWER] if lower else BYTE_CODE
        self.hash = mix(RangeHash(code[data]).raw(self.start, self.end))
        if second:
            code = BYTE_CODE_2[LOWER] if lower else BYTE_CODE_2
            self.hash_2 = mix(RangeHash(code[data]).raw(self.start, self.end))

    def windows(self, n: int) -> np.ndarray:
        """True where n words of one row start."""
        out = np.zeros(len(self.start), dtype=bool)
        if len(out) >= n:
            out[: len(out) - n + 1] = self.row[n - 1 :] == self.row[: len(out) - n + 1]
        return out


def covered(starts: np.ndarray, width: np.ndarray | int, n: int) -> np.ndarray:
    """True for each of n positions inside some [start, start + width)."""
    step = np.zeros(n + 1, dtype=np.int32)
    np.add.at(step, starts, 1)
    np.add.at(step, starts + width, -1)
    return np.cumsum(step[:n]) > 0


def leftmost_minimum(values: np.ndarray, width: int) -> np.ndarray:
    """For every window of width values, the position of its least value (the leftmost of equals)."""
    n = len(values) - width + 1
    if n <= 0:
        return np.zeros(0, dtype=np.int64)
    at = np.arange(len(values), dtype=np.int64)
    done = 1
    while done < width:
        step = min(done, width - done)
        left, right = at[: len(at) - step], at[step:]
        at = np.where(values[right] < values[left], right, left)
        done += step
    return at[:n]
