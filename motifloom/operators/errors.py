"""Error models: how the marks of a pattern follow from those of its prefix and of one item.

Two renderings with the same results. The column rendering works on ``ARRAY<BIGINT>`` bit sequences (``functions.bits``) and is meant for
given patterns. The integer rendering works on Python integers, in which position i is bit i - 1, and drives the miners: one
operation handles a whole segment.
"""

from __future__ import annotations

from typing import NamedTuple

from pyspark.sql import Column
from pyspark.sql import functions as F

from motifloom.functions import bits as B


class ErrorModel(NamedTuple):
    """``kind`` is insertion or deletion; tolerance 0 is exact matching in either."""

    kind: str
    tolerance: int

    @staticmethod
    def insertion(tolerance: int) -> ErrorModel:
        return ErrorModel("insertion", tolerance)

    @staticmethod
    def deletion(tolerance: int) -> ErrorModel:
        return ErrorModel("deletion", tolerance)

    @staticmethod
    def exact() -> ErrorModel:
        return ErrorModel("insertion", 0)

    def reach(self, length: int) -> int:
        """Positions behind a start that an occurrence of a pattern of ``length`` may touch."""
        return length - 1 + (self.tolerance if self.kind == "insertion" else 0)

    # Integer rendering: a state is (planes or unions, marks of the whole pattern).

    def root(self, item: int, valid: int) -> tuple:
        if self.kind == "insertion":
            return (item, *[0] * self.tolerance), item
        return (valid,) * (self.tolerance + 1), item

    def extend(self, state: tuple, first: int, item: int, length: int, valid: int) -> tuple:
        """State of a pattern of ``length`` items followed by ``item``; ``first`` marks the pattern's first item."""
        planes = state[0]
        out, seen = [], 0
        if self.kind == "insertion":
            shifted, mask = item >> length, 0
            for plane in planes:
                seen |= plane
                out.append(seen & shifted)
                mask |= out[-1]
                shifted >>= 1
            return tuple(out), mask
        # Unions over at most e deletions of the tail (all items but the first), which had length - 1 items.
        for e, union in enumerate(planes):
            if e >= length:
                out.append(valid)
            else:
                out.append((planes[e - 1] if e else 0) | (union & (item >> (length - 1 - e))))
        return tuple(out), first if length <= self.tolerance else first & (out[self.tolerance] >> 1)


# Column rendering.


def extend_exact(prefix: Column, item: Column, m: int, nbits: int) -> Column:
    """Marks of a pattern of ``m`` items from those of its first m - 1 and of its last."""
    return B.band(prefix, B.lshift(item, m - 1, nbits))


def root_planes(item: Column, tolerance: int, nbits: int) -> list[Column]:
    return [item, *[B.constant(0, nbits)] * tolerance]


def extend_insertion_direct(planes: list[Column], item: Column, m: int, nbits: int) -> list[Column]:
    """Plane e marks starts with exactly e inserted items: each plane from its own union and its own shift."""
    out = []
    for e in range(len(planes)):
        union = planes[0]
        for p in planes[1 : e + 1]:
            union = B.bor(union, p)
        out.append(B.band(union, B.lshift(item, m + e - 1, nbits)))
    return out


def extend_insertion(planes: list[Column], item: Column, m: int, nbits: int) -> list[Column]:
    """The same with a running union and one shift more for each plane."""
    union, shifted = planes[0], B.lshift(item, m - 1, nbits)
    out = [B.band(union, shifted)]
    for plane in planes[1:]:
        union, shifted = B.bor(union, plane), B.lshift(shifted, 1, nbits)
        out.append(B.band(union, shifted))
    return out


def union_of(planes: list[Column]) -> Column:
    out = planes[0]
    for p in planes[1:]:
        out = B.bor(out, p)
    return out


def deletion_planes(items: list[Column], tolerance: int, nbits: int) -> list[Column]:
    """Planes of a tail, given its items' marks: plane e marks positions where exactly e of its items are missing."""
    planes = [items[0], *[B.bnot(items[0], nbits) if e == 1 else B.constant(0, nbits) for e in range(1, tolerance + 1)]]
    for t, item in enumerate(items[1:], 2):
        absent, before = B.bnot(item, nbits), planes
        planes = [extend_exact(before[0], item, t, nbits)]
        for e in range(1, tolerance + 1):
            if e > t:
                planes.append(B.constant(0, nbits))
            elif e == t:
                planes.append(B.bnot(planes[0], nbits))
            else:
                read = B.band(before[e], B.lshift(item, t - e - 1, nbits))
                planes.append(B.bor(read, B.band(before[e - 1], B.lshift(absent, t - e, nbits, fill=1))))
    return planes


def deletion_mask(items: list[Column], tolerance: int, nbits: int) -> Column:
    """Starts of a pattern under deletion, by the planes of its tail and their running unions."""
    if len(items) <= tolerance + 1:
        return items[0]
    tail = items[1:]
    running = [union_of(deletion_planes(tail[:1], tolerance, nbits)[: e + 1]) for e in range(tolerance + 1)]
    planes = deletion_planes(tail[:1], tolerance, nbits)
    for t in range(2, len(tail) + 1):
        item, fresh = tail[t - 1], []
        for e in range(tolerance + 1):
            if e >= t:
                fresh.append(B.valid(nbits))
                continue
            read = B.band(planes[e], B.lshift(item, t - 1 - e, nbits))
            fresh.append(B.bor(running[e - 1], read) if e else read)
        planes, running = deletion_planes(tail[:t], tolerance, nbits), fresh
    return B.band(items[0], B.lshift(running[tolerance], 1, nbits))


def deletion_mask_union(items: list[Column], tolerance: int, nbits: int) -> Column:
    """The same without complements: only unions over at most e missing items are kept."""
    if len(items) <= tolerance + 1:
        return items[0]
    union = [B.valid(nbits)] * (tolerance + 1)
    for t, item in enumerate(items[1:], 1):
        fresh = []
        for e in range(tolerance + 1):
            if e >= t:
                fresh.append(B.valid(nbits))
            else:
                read = B.band(union[e], B.lshift(item, t - 1 - e, nbits))
                fresh.append(B.bor(union[e - 1], read) if e else read)
        union = fresh
    return B.band(items[0], B.lshift(union[tolerance], 1, nbits))


def mask(items: list[Column], model: ErrorModel, nbits: int, planes: str = "incremental") -> Column:
    """Fault-tolerant starts of the pattern whose items' marks are given; ``planes`` chooses the recurrence."""
    if model.kind == "deletion":
        return (deletion_mask if planes == "direct" else deletion_mask_union)(items, model.tolerance, nbits)
    return union_of(insertion_planes(items, model.tolerance, nbits, planes))


def insertion_planes(items: list[Column], tolerance: int, nbits: int, planes: str = "incremental") -> list[Column]:
    step = extend_insertion_direct if planes == "direct" else extend_insertion
    state = root_planes(items[0], tolerance, nbits)
    for m, item in enumerate(items[1:], 2):
        state = step(state, item, m, nbits)
    return state
