"""Vectorised word hashing over whole Arrow string columns.

A 256-entry table says for each byte whether it separates words (0) or which byte it counts as. All work is done on the
column's value buffer at once; nothing is done per word in Python.
"""

from __future__ import annotations

from typing import NamedTuple

import numpy as np
import pyarrow as pa

_GOLDEN = np.uint64(0x9E3779B97F4A7C15)
_MIX1, _MIX2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_BASE = np.uint64(0xD6E8FEB86659FD93)
SPACES = (0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D)


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser of the SplitMix64 generator."""
    x = (x ^ (x >> np.uint64(30))) * _MIX1
    x = (x ^ (x >> np.uint64(27))) * _MIX2
    return x ^ (x >> np.uint64(31))


#: A 64-bit value per byte value.
_VALUES = mix(np.arange(1, 257, dtype=np.uint64) * _GOLDEN)


def byte_table(lower: bool = False, words_only: bool = False) -> np.ndarray:
    """Separators: white space, or with ``words_only`` every ASCII byte but letters and digits."""
    table = np.arange(256, dtype=np.uint8)
    if lower:
        table[65:91] += 32
    for b in range(128):
        if b == 0 and not words_only:
            table[b] = 255  # byte 0 is a word byte; 255 never occurs in UTF-8
        if b in SPACES or (words_only and not chr(b).isalnum()):
            table[b] = 0
    return table


class Words(NamedTuple):
    """Words of a column in order; ``row`` is each word's row, ``first`` each row's first word (one more at the end)."""

    buffer: np.ndarray
    start: np.ndarray
    end: np.ndarray
    row: np.ndarray
    first: np.ndarray
    hash: np.ndarray

    def bytes(self, i: int) -> bytes:
        return self.buffer[self.start[i] : self.end[i]].tobytes()

    def count(self) -> np.ndarray:
        return np.diff(self.first)


def column_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(value bytes, row offsets) of a string column; null rows are empty."""
    if not pa.types.is_large_string(column.type):
        column = column.cast(pa.large_string())
    if column.null_count:
        column = column.fill_null("")
    n = len(column)
    _, offsets, values = column.buffers()
    at = np.frombuffer(offsets, np.int64)[column.offset : column.offset + n + 1] if n else np.zeros(1, np.int64)
    data = np.frombuffer(values, np.uint8)[at[0] : at[-1]] if values is not None and n else np.empty(0, np.uint8)
    return data, at - at[0]


PIECE = 1 << 20


def slices(batch: pa.RecordBatch, text: int = 1, limit: int = 1 << 22):
    """Parts of ``batch`` whose text column holds about ``limit`` bytes each, so that work arrays stay small."""
    _, offsets = column_bytes(batch.column(text))
    at = 0
    while at < batch.num_rows:
        to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + limit, side="right")) - 1)
        yield batch.slice(at, to - at)
        at = to


def words(column: pa.Array, table: np.ndarray) -> Words:
    data, offsets = column_bytes(column)
    n, at, parts = len(data), 0, []
    while at < n:  # bytes are taken in pieces that end at a separator or at a row's end
        to = min(n, at + PIECE)
        while to < n and table[data[to]] != 0:
            more = table[data[to : to + PIECE]]
            stop = np.flatnonzero(more == 0)
            to += int(stop[0]) if stop.size else len(more)
        parts.append(_piece(data, at, to, offsets, table))
        at = to
    start, end, hashed = (np.concatenate([p[k] for p in parts]) if parts else np.empty(0, t) for k, t in enumerate((np.int64, np.int64, np.uint64)))
    first = np.searchsorted(start, offsets, side="left")
    row = np.repeat(np.arange(len(offsets) - 1), np.diff(first))
    return Words(data, start, end, row, first, hashed)


def _piece(data: np.ndarray, lo: int, hi: int, offsets: np.ndarray, table: np.ndarray):
    mapped = table[data[lo:hi]]
    inside = mapped != 0
    padded = np.zeros(hi - lo + 2, dtype=bool)
    padded[1:-1] = inside
    opens, closes = inside & ~padded[:-2], inside & ~padded[2:]
    edges = offsets[np.searchsorted(offsets, lo, side="right") : np.searchsorted(offsets, hi, side="left")] - lo
    opens[edges] |= inside[edges]
    closes[edges - 1] |= inside[edges - 1]
    start, end = np.flatnonzero(opens), np.flatnonzero(closes) + 1
    if not len(start):
        return start, end, np.empty(0, np.uint64)
    size = end - start
    head = np.concatenate([[0], np.cumsum(size)[:-1]])
    place = np.arange(int(size.sum())) - np.repeat(head, size)
    power = np.ones(int(size.max()), dtype=np.uint64)
    power[1:] = _BASE
    np.multiply.accumulate(power, out=power)
    value = _VALUES[mapped[inside]] * power[place]
    return start + lo, end + lo, mix(np.add.reduceat(value, head) ^ (size.astype(np.uint64) * _GOLDEN))


def runs(w: Words, n: int, odd: int = 0) -> np.ndarray:
    """Hash of the ``n`` words from each word on; only meaningful where those lie in one row."""
    out = np.zeros(max(0, len(w.hash) - n + 1), dtype=np.uint64)
    step = _BASE ^ np.uint64(2 * odd)
    factor = np.uint64(1)
    for k in range(n):
        out += w.hash[k : k + len(out)] * factor
        with np.errstate(over="ignore"):
            factor = factor * step
    return mix(out)


def whole(w: Words, n: int) -> np.ndarray:
    """Whether the ``n`` words from each word on lie in one row (as long as ``runs``)."""
    k = max(0, len(w.hash) - n + 1)
    return w.row[:k] == w.row[n - 1 : n - 1 + k]
