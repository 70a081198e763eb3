"""Variable-order byte contexts inside words, for whole batches of distinct words at once.

A word is the symbols boundary, b1, .., bn, boundary; each symbol after the first is predicted from up to ``depth`` symbols
before it in the word. A key packs order (top byte), context bytes and the predicted symbol (low byte).
"""

from __future__ import annotations

import numpy as np

from motifloom.llm.words import Words

BOUNDARY, STOP = 0x20, 0x0A
MAX_DEPTH = 6
_8 = np.uint64(8)


def distinct(w: Words) -> tuple[np.ndarray, np.ndarray]:
    """(index of one occurrence of each distinct word, number of its distinct word for every word)."""
    _, at, inverse = np.unique(w.hash, return_index=True, return_inverse=True)
    return at, inverse


def flatten(buffer: np.ndarray, start: np.ndarray, end: np.ndarray, table: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(symbols of the words with both boundaries, offset of each word's first boundary)."""
    size = end - start
    offset = np.concatenate([[0], np.cumsum(size + 2)]).astype(np.int64)
    symbols = np.full(int(offset[-1]), BOUNDARY, dtype=np.uint8)
    inner = np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size)
    symbols[np.repeat(offset[:-1] + 1, size) + inner] = table[buffer[np.repeat(start, size) + inner]]
    return symbols, offset


def keys(symbols: np.ndarray, offset: np.ndarray, depth: int) -> np.ndarray:
    """The longest key of every predicted symbol, words in order, ``size + 1`` keys each."""
    length = np.diff(offset)
    place = np.arange(len(symbols)) - np.repeat(offset[:-1], length)
    context = np.zeros(len(symbols), dtype=np.uint64)
    for back in range(1, depth + 1):
        there = np.flatnonzero(place >= back)
        context[there] |= symbols[there - back].astype(np.uint64) << np.uint64(8 * (back - 1))
    order = np.minimum(place, depth).astype(np.uint64)
    return ((order << np.uint64(56)) | (context << _8) | symbols)[place > 0]


def order_of(key: np.ndarray) -> np.ndarray:
    return (key >> np.uint64(56)).astype(np.int64)


def shorten(key: np.ndarray, order: int) -> np.ndarray:
    """Keys with their context cut to ``order`` symbols (which must not exceed their own order)."""
    return (np.uint64(order) << np.uint64(56)) | (key & np.uint64((1 << (8 * order + 8)) - 1))


def context_of(key: np.ndarray) -> np.ndarray:
    """Keys without their symbol."""
    return key >> _8


def lookup(table: np.ndarray, wanted: np.ndarray) -> np.ndarray:
    """Position of each wanted value in the sorted ``table``, len(table) where it is missing."""
    if not len(table):
        return np.zeros(len(wanted), dtype=np.int64)
    at = np.searchsorted(table, wanted)
    at[at == len(table)] = 0
    return np.where(table[at] == wanted, at, len(table))


def weighted(key: np.ndarray, weight: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys, sorted, with the sum of their weights."""
    if not len(key):
        return key, weight
    order = np.argsort(key, kind="stable")
    key, weight = key[order], weight[order]
    first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
    return key[first], np.add.reduceat(weight, first)
