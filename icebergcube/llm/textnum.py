"""Words and shingles as 64-bit numbers, many documents at a time."""

from __future__ import annotations

import ctypes
import sys
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

_BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(_BASE, -1, 1 << 64)
_POWERS: list[np.ndarray] = []

#: Bytes that separate words, space and the controls 9 to 13.
BLANK = np.zeros(256, bool)
BLANK[[9, 10, 11, 12, 13, 32]] = True
LOWER = np.arange(256, dtype=np.uint64)
LOWER[65:91] += 32


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64 bits in which each input bit moves about half of the output bits."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if not _POWERS or len(_POWERS[0]) < n:
        size = max(1 << 16, 1 << int(n - 1).bit_length())
        _POWERS[:] = [np.cumprod(np.concatenate([np.ones(1, np.uint64), np.full(size - 1, b, np.uint64)]), dtype=np.uint64) for b in (_BASE, _INVERSE)]
    return _POWERS[0][:n], _POWERS[1][:n]


def chunks(column: pa.Array, limit: int = 1 << 20) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, row after the last, bytes, byte offsets of rows) with about `limit` bytes each; null texts are empty."""
    column = column.fill_null("") if column.null_count else column
    wide = pa.types.is_large_string(column.type)
    offsets = np.frombuffer(column.buffers()[1], np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    data = column.buffers()[2]
    data = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    row = 0
    while row < len(column):
        end = max(row + 1, int(np.searchsorted(offsets, offsets[row] + limit, "right")) - 1)
        yield row, end, data[offsets[row] : offsets[end]], offsets[row : end + 1] - offsets[row]
        row = end


def words(data: np.ndarray, offsets: np.ndarray, inside: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, end, row) of each run of bytes that `inside` allows; runs end with their row."""
    on = np.empty(len(data) + 2, bool)
    on[0] = on[-1] = False
    on[1:-1] = inside[data]
    first, last = on[1:-1] & ~on[:-2], on[1:-1] & ~on[2:]
    edge = offsets[1:-1]
    edge = edge[(edge > 0) & (edge < len(data))]
    first[edge] = on[1:-1][edge]
    last[edge - 1] = on[1:-1][edge - 1]
    start = np.flatnonzero(first)
    return start, np.flatnonzero(last) + 1, np.searchsorted(offsets, start, "right") - 1


class Hasher:
    """Hashes of byte ranges of one chunk, A-Z lowered."""

    def __init__(self, data: np.ndarray) -> None:
        power, self.back = _powers(len(data) + 1)
        self.sums = np.zeros(len(data) + 1, np.uint64)
        np.cumsum((LOWER[data] + np.uint64(1)) * power[: len(data)], out=self.sums[1:])

    def __call__(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix((self.sums[end] - self.sums[start]) * self.back[start])


def shingle_sets(data: np.ndarray, offsets: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """(hashes, bounds): sorted distinct n-word shingles of row r are hashes[bounds[r]:bounds[r + 1]].

    A row of fewer words is one shingle, a row without words none.
    """
    rows = len(offsets) - 1
    start, end, row = words(data, offsets, ~BLANK)
    h = Hasher(data)(start, end)
    count = np.bincount(row, minlength=rows)
    base = np.concatenate([[0], np.cumsum(count)])
    total = len(h)
    out = np.zeros(max(0, total - n + 1), np.uint64)
    for k in range(n):
        out += mix(h[k : k + len(out)] + np.uint64(k + 1)) * np.uint64(2 * k + 3)
    whole = np.flatnonzero(row[: len(out)] == row[n - 1 : n - 1 + len(out)]) if len(out) else np.zeros(0, np.int64)
    short = np.flatnonzero((count > 0) & (count < n))
    alone = np.zeros(len(short), np.uint64)
    for k in range(n - 1):
        has = count[short] > k
        alone[has] += mix(h[base[short[has]] + k] + np.uint64(k + 1)) * np.uint64(2 * k + 3)
    values = mix(np.concatenate([out[whole], alone + count[short].astype(np.uint64) * np.uint64(0x51ED270B)]))
    owner = np.concatenate([row[whole], short])
    order = np.argsort(owner, kind="stable") if len(short) else slice(None)
    values, owner = values[order], owner[order]
    cuts = np.concatenate([[0], np.cumsum(np.bincount(owner, minlength=rows))])
    for r in range(rows):
        values[cuts[r] : cuts[r + 1]].sort()
    keep = np.ones(len(values), bool)
    keep[1:] = (values[1:] != values[:-1]) | (owner[1:] != owner[:-1])
    return values[keep], np.concatenate([[0], np.cumsum(np.bincount(owner[keep], minlength=rows))])


def hand_back() -> None:
    """Returns freed memory to the system: Python workers live on, and the next stage needs the room."""
    pa.default_memory_pool().release_unused()
    if sys.platform == "linux":
        ctypes.CDLL(None).malloc_trim(0)
