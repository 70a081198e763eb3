"""Searches over patterns, written once over an expander that gives frequencies of one-item extensions.

``Local`` expands over one packed sequence inside a task; ``operators.mining`` has an expander that does it over
segments on a cluster. Patterns are tuples of items; the order among equal frequencies is longer first, then by items.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterable
from typing import NamedTuple

import numpy as np

from motifloom.operators.errors import ErrorModel

Pattern = tuple


class Round(NamedTuple):
    """One step of a search: patterns expanded to, candidates generated, survivors, threshold in force."""

    candidates: int
    survivors: int
    threshold: int


class TooMany(RuntimeError):
    """The guard on candidates was reached; results would be incomplete."""


def marks(items: list) -> dict:
    """Integer marks of every item: position i is bit i - 1."""
    names, number = np.unique(np.array(items, dtype=object).astype(str), return_inverse=True)
    return {str(x): int.from_bytes(np.packbits(number == k, bitorder="little").tobytes(), "little") for k, x in enumerate(names)}


class Local:
    """Expander over one sequence; ``owned`` first positions count as starts. States of live patterns are kept.

    ``item_cap``, a least frequency, leaves out items that cannot be in a pattern that frequent (off where candidates are compared).
    """

    def __init__(self, items: list, model: ErrorModel, alphabet: Iterable | None = None, owned: int | None = None, item_cap: int = 0):
        self.model, self.at = model, marks(items) if items else {}
        self.alphabet = sorted(alphabet if alphabet is not None else self.at)
        if item_cap and model.kind == "insertion":
            # One occurrence of an item ends at most tolerance + 1 starts, so rarer items are in no frequent pattern.
            self.alphabet = [x for x in self.alphabet if (model.tolerance + 1) * self.at.get(x, 0).bit_count() >= item_cap]
        self.valid = (1 << len(items)) - 1
        self.owned = (1 << (len(items) if owned is None else owned)) - 1
        self.states: dict[Pattern, tuple] = {}

    def state(self, pattern: Pattern) -> tuple:
        found = self.states.get(pattern)
        if found is None:
            item = self.at.get(pattern[-1], 0)
            if len(pattern) == 1:
                found = self.model.root(item, self.valid)
            else:
                found = self.model.extend(self.state(pattern[:-1]), self.at.get(pattern[0], 0), item, len(pattern) - 1, self.valid)
            self.states[pattern] = found
        return found

    def expand(self, patterns: list[Pattern]) -> list[tuple[Pattern, int]]:
        out = []
        for p in patterns:
            for x in self.alphabet:
                child = (*p, x)
                freq = (self.state(child)[1] & self.owned).bit_count()
                if freq:
                    out.append((child, freq))
                else:
                    del self.states[child]
        return out


def order(entry: tuple[Pattern, int]) -> tuple:
    return (-entry[1], -len(entry[0]), entry[0])


def spans(pattern: Pattern) -> Iterable[Pattern]:
    """Proper contiguous parts."""
    n = len(pattern)
    return {pattern[i:j] for i in range(n) for j in range(i + 1, n + 1)} - {pattern}


def non_trivial(patterns: dict[Pattern, int]) -> dict[Pattern, int]:
    """Those that no longer pattern of the same frequency contains."""
    trivial = {s for p, f in patterns.items() for s in spans(p) if patterns.get(s) == f}
    return {p: f for p, f in patterns.items() if p not in trivial}


def guard(rounds: list[Round], limit: int, more: int = 0) -> None:
    """Fails before a step of ``more`` candidates would pass the limit."""
    if sum(r.candidates for r in rounds) + more > limit:
        raise TooMany(f"more than {limit} candidates; raise min_freq, set max_len or raise max_candidates")


def exhaustive(expander, min_freq: int, max_len: int | None = None, max_candidates: int = 5_000_000) -> tuple[dict[Pattern, int], list[Round]]:
    """All fault-tolerant repeating patterns, a length at a time. The candidates are those of a depth-first search: pruning
    depends on the prefix alone."""
    found: dict[Pattern, int] = {}
    frontier, rounds = [()], []
    while frontier and (max_len is None or len(frontier[0]) < max_len):
        n = len(frontier) * len(expander.alphabet)
        guard(rounds, max_candidates, n)
        kept = [(p, f) for p, f in expander.expand(frontier) if f >= min_freq]
        rounds.append(Round(n, len(kept), min_freq))
        found |= dict(kept)
        frontier = [p for p, _ in kept]
    return found, rounds


def grow(expander, length: int, min_freq: int, max_candidates: int) -> tuple[dict[Pattern, int], list[Round]]:
    """Patterns of exactly ``length`` items under a fixed threshold."""
    kept, rounds = {(): 0}, []
    for _ in range(length):
        n = len(kept) * len(expander.alphabet)
        guard(rounds, max_candidates, n)
        kept = {p: f for p, f in expander.expand(list(kept)) if f >= min_freq}
        rounds.append(Round(n, len(kept), min_freq))
    return kept, rounds


def banded(expander, min_len: int, k: int, min_freq: int, max_len: int | None = None, batch_bands: int = 1, max_candidates: int = 5_000_000) -> tuple[list[tuple[Pattern, int]], list[Round]]:
    """The exact top k: patterns are finished a frequency at a time from the highest, so nothing is revoked.

    A child is at most as frequent as its parent: once every unexpanded pattern is below f, all patterns of frequency f
    are known, and non-triviality compares equal frequencies only. Weaker patterns wait; they are not dropped.
    """
    waiting, rounds = grow(expander, min_len, min_freq, max_candidates)
    known, done = dict(waiting), []
    while waiting and len(done) < k:
        bands = sorted(set(waiting.values()), reverse=True)[:batch_bands]
        while True:
            now = [p for p, f in waiting.items() if f >= bands[-1]]
            if not now:
                break
            for p in now:
                del waiting[p]
            now = [p for p in now if max_len is None or len(p) < max_len]
            guard(rounds, max_candidates, len(now) * len(expander.alphabet))
            kept = {p: f for p, f in expander.expand(now) if f >= min_freq} if now else {}
            rounds.append(Round(len(now) * len(expander.alphabet), len(kept), bands[-1]))
            known |= kept
            waiting |= kept
        for f in sorted({f for f in known.values() if f >= bands[-1]}, reverse=True):
            done += sorted(non_trivial({p: g for p, g in known.items() if g == f}).items(), key=order)
            known = {p: g for p, g in known.items() if g != f}
    return done[:k], rounds


class TopSet:
    """Non-trivial patterns seen so far, updated one at a time."""

    def __init__(self, entries: list[tuple[Pattern, int]] = ()):
        self.entries: dict[Pattern, int] = dict(entries)

    def add(self, pattern: Pattern, freq: int) -> None:
        same = [p for p, f in self.entries.items() if f == freq and p != pattern]
        if any(len(p) > len(pattern) and pattern in spans(p) for p in same):
            self.entries.pop(pattern, None)
            return
        inside = spans(pattern)
        for p in same:
            if p in inside:
                del self.entries[p]
        self.entries[pattern] = freq

    def best(self, k: int) -> list[tuple[Pattern, int]]:
        return sorted(self.entries.items(), key=order)[:k]


def raising(expander, min_len: int, k: int, min_freq: int, max_len: int | None = None, raise_threshold: bool = True, prioritise: bool = True, max_candidates: int = 5_000_000) -> tuple[list[tuple[Pattern, int]], list[Round]]:
    """The heap search as published: the threshold rises to the k-th frequency of a provisional set.

    The set is filled before non-triviality is settled, so a collapse of two members can leave the threshold too high:
    results may differ from the exhaustive ones. Flags switch either strategy off.
    """
    start, rounds = grow(expander, min_len, min_freq, max_candidates)
    heap = [((order(e) if prioritise else (e[0],)), *e) for e in start.items()]
    heapq.heapify(heap)
    threshold, top = min_freq, TopSet(sorted(start.items(), key=order)[:k])
    while heap:
        if raise_threshold:
            best = top.best(k)
            top.entries = dict(best)
            if len(best) >= k:
                threshold = max(threshold, best[-1][1])
        _, pattern, freq = heapq.heappop(heap)
        if freq < threshold:
            continue
        if max_len is None or len(pattern) < max_len:
            guard(rounds, max_candidates, len(expander.alphabet))
            kept = [(p, f) for p, f in expander.expand([pattern]) if f >= threshold]
            rounds.append(Round(len(expander.alphabet), len(kept), threshold))
            for e in kept:
                heapq.heappush(heap, ((order(e) if prioritise else (e[0],)), *e))
        top.add(pattern, freq)
    return top.best(k), rounds


def top_of(found: dict[Pattern, int], min_len: int, k: int) -> list[tuple[Pattern, int]]:
    return sorted(((p, f) for p, f in non_trivial(found).items() if len(p) >= min_len), key=order)[:k]


def search(expander, strategy: str, min_len: int, k: int, min_freq: int, max_len: int | None, max_candidates: int, options: dict) -> tuple[list[tuple[Pattern, int]], list[Round], int]:
    """(top k, rounds, number of repeating patterns known) by any strategy. ``auto`` takes bands: exact, and never more candidates."""
    if strategy == "exhaustive":
        found, rounds = exhaustive(expander, min_freq, max_len, max_candidates)
        return top_of(found, min_len, k), rounds, len(found)
    if strategy == "raising":
        best, rounds = raising(expander, min_len, k, min_freq, max_len, max_candidates=max_candidates, **options)
    elif strategy in ("banded", "auto"):
        best, rounds = banded(expander, min_len, k, min_freq, max_len, max_candidates=max_candidates, **options)
    else:
        raise ValueError(f"unknown strategy {strategy!r}")
    return best, rounds, sum(r.survivors for r in rounds)
