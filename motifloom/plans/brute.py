"""Definitions taken literally, for tests and small checks: no recurrences, no bits."""

from __future__ import annotations

from itertools import combinations, product

from motifloom.operators.errors import ErrorModel


def subsequence(a: str, b: str) -> bool:
    it = iter(b)
    return all(x in it for x in a)


def starts(seq: str, pattern: str, model: ErrorModel) -> set[int]:
    """Start positions, from 1, of ``pattern`` in ``seq`` under the model."""
    found, m = set(), len(pattern)
    for i in range(len(seq)):
        if seq[i] != pattern[0]:
            continue
        if model.kind == "insertion":
            for e in range(model.tolerance + 1 if m > 1 else 1):
                window = seq[i : i + m + e]
                if len(window) == m + e and window[-1] == pattern[-1] and (m == 1 or subsequence(pattern[1:-1], window[1:-1])):
                    found.add(i + 1)
        else:
            for e in range(min(model.tolerance, m - 1) + 1):
                window = seq[i : i + m - e]
                if len(window) == m - e and any("".join(pattern[1 + k] for k in keep) == window[1:] for keep in combinations(range(m - 1), m - 1 - e)):
                    found.add(i + 1)
    return found


def repeating(seqs: list[str], model: ErrorModel, min_freq: int, max_len: int) -> dict[str, int]:
    """All fault-tolerant repeating patterns of up to ``max_len`` items with their frequency over all sequences."""
    items, out = sorted({c for s in seqs for c in s}), {}
    for n in range(1, max_len + 1):
        for p in product(items, repeat=n):
            freq = sum(len(starts(s, "".join(p), model)) for s in seqs)
            if freq >= min_freq:
                out["".join(p)] = freq
    return out


def non_trivial(patterns: dict[str, int]) -> dict[str, int]:
    return {p: f for p, f in patterns.items() if not any(len(q) > len(p) and g == f and p in q for q, g in patterns.items())}


def top_k(patterns: dict[str, int], min_len: int, k: int) -> list[tuple[str, int]]:
    best = [(p, f) for p, f in non_trivial(patterns).items() if len(p) >= min_len]
    return sorted(best, key=lambda x: (-x[1], -len(x[0]), x[0]))[:k]
