"""Vectorised numpy kernels over the UTF-8 bytes of Arrow string columns.

Texts are handled in chunks of whole rows of about CHUNK bytes, so memory stays bounded by the chunk
(or by one text, where a single text is longer). Texts are always read whole.
"""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa

CHUNK = 1_000_000
_U = np.uint64
_BASE = 0x9E3779B97F4A7C15 | 1
_BASE_INV = pow(_BASE, -1, 1 << 64)

with np.errstate(over="ignore"):
    _BYTE_CODE = np.random.default_rng(20240601).integers(1, 2**63, 256, dtype=np.int64).astype(_U) | _U(1)

LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

#: Words are runs of anything but space and the control characters 9 to 13.
SPACE_SEPARATED = np.ones(256, bool)
SPACE_SEPARATED[[32, 9, 10, 11, 12, 13]] = False
#: Words are runs of digits, letters and everything beyond ASCII (after lower-casing A-Z).
ALNUM_WORDS = np.zeros(256, bool)
ALNUM_WORDS[48:58] = ALNUM_WORDS[97:123] = ALNUM_WORDS[128:] = True

_powers: list[np.ndarray] = [np.ones(1, _U), np.ones(1, _U)]


def _power_tables(n: int) -> list[np.ndarray]:
    if len(_powers[0]) < n:
        size = max(n, CHUNK + 1)
        for k, base in enumerate((_BASE, _BASE_INV)):
            a = np.full(size, base, _U)
            a[0] = 1
            _powers[k] = np.multiply.accumulate(a)
    return _powers


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit affects every output bit."""
    x = x ^ (x >> _U(30))
    x = x * _U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> _U(27))
    x = x * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


def text_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bytes, row bounds (n + 1) and null mask of a string column; nulls have no bytes."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if not pa.types.is_large_string(column.type):
        column = column.cast(pa.large_string())
    if column.null_count:
        nulls = np.asarray(column.is_null())
        column = column.fill_null("")
    else:
        nulls = np.zeros(len(column), bool)
    _, off, data = column.buffers()
    bounds = np.frombuffer(off, np.int64, len(column) + 1, column.offset * 8) if off is not None else np.zeros(1, np.int64)
    buf = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return buf, bounds, nulls


def row_chunks(bounds: np.ndarray, size: int = CHUNK) -> Iterator[tuple[int, int]]:
    """Row ranges of about ``size`` bytes each."""
    i, n = 0, len(bounds) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(bounds, bounds[i] + size, "right")) - 1)
        yield i, min(j, n)
        i = min(j, n)


class Words:
    """Words of some rows: byte spans, hash of each word and the row of each word."""

    def __init__(self, buf: np.ndarray, bounds: np.ndarray, i: int, j: int, is_word: np.ndarray, hashes: bool = True):
        lo, hi = int(bounds[i]), int(bounds[j])
        b = LOWER[buf[lo:hi]]
        rows = (bounds[i : j + 1] - lo).astype(np.int64)
        inside = is_word[b]
        cut = np.zeros(hi - lo + 1, bool)  # a row starts here
        cut[rows] = True
        prev = np.empty_like(inside)
        if len(b):
            prev[0] = False
            prev[1:] = inside[:-1]
            starts = np.flatnonzero(inside & (~prev | cut[:-1]))
            nxt = np.empty_like(inside)
            nxt[-1] = False
            nxt[:-1] = inside[1:]
            ends = np.flatnonzero(inside & (~nxt | cut[1:])) + 1
        else:
            starts = ends = np.zeros(0, np.int64)
        self.bytes, self.starts, self.ends = b, starts, ends
        self.first = np.searchsorted(starts, rows)  # index of each row's first word, with an end mark
        self.n_rows = j - i
        if hashes:
            up, down = _power_tables(len(b) + 1)
            sums = np.zeros(len(b) + 1, _U)
            np.cumsum(_BYTE_CODE[b] * up[: len(b)], out=sums[1:])
            self.hash = mix((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(_U))

    def counts(self) -> np.ndarray:
        return np.diff(self.first)

    def row_of_word(self) -> np.ndarray:
        return np.repeat(np.arange(self.n_rows), self.counts())

    def grams(self, k: int) -> tuple[np.ndarray, np.ndarray]:
        """Order-aware hashes of k consecutive words within a row, and the row of each."""
        h, n = self.hash, len(self.hash)
        if n < k:
            return np.zeros(0, _U), np.zeros(0, np.int64)
        row = self.row_of_word()
        g = np.zeros(n - k + 1, _U)
        for t in range(k):
            g = g * _U(0xD6E8FEB86659FD93) + h[t : n - k + 1 + t]
        g = mix(g + _U(k))
        keep = row[: n - k + 1] == row[k - 1 :]
        return g[keep], row[: n - k + 1][keep]


def to_batches(schema: pa.Schema, columns: dict) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(columns[f.name], type=f.type) if not isinstance(columns[f.name], (pa.Array, pa.ChunkedArray)) else columns[f.name].cast(f.type) for f in schema], schema=schema)


#: Functions that empty caches which may outlive a task.
CACHES: list[Callable[[], None]] = []


def give_back(caches: bool = True) -> None:
    """Return memory to the system: workers live on between tasks and share an executor's memory.

    Caches that an operator keeps between its own tasks go as soon as another operator's task has run.
    """
    for empty in CACHES if caches else ():
        empty()
    _powers[:] = [np.ones(1, _U), np.ones(1, _U)]
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):
        pass  # another C library


def list_array(values: np.ndarray, counts: np.ndarray, kind: pa.DataType) -> pa.Array:
    """A list column from flat values and the length of each list."""
    off = np.zeros(len(counts) + 1, np.int32)
    np.cumsum(counts, out=off[1:])
    return pa.ListArray.from_arrays(pa.array(off), pa.array(values, type=kind))
