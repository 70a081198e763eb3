"""Containment tests and least error counts as column functions over arrays of items."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def is_subsequence(a: Column, b: Column) -> Column:
    """Whether the items of ``a`` occur in ``b`` in order, gaps allowed."""
    reached = F.aggregate(b, F.lit(1), lambda k, x: F.when(F.try_element_at(a, k).eqNullSafe(x) & (k <= F.size(a)), k + 1).otherwise(k))
    return reached > F.size(a)


def is_subpattern(a: Column, b: Column) -> Column:
    """Whether the items of ``a`` occur in ``b`` next to one another."""
    starts = F.when(F.size(b) >= F.size(a), F.sequence(F.lit(1), F.size(b) - F.size(a) + 1)).otherwise(F.array().cast("array<int>"))
    return F.exists(starts, lambda i: F.slice(b, i, F.size(a)) == a)


def least_insertions(pattern: Column, window: Column) -> Column:
    """Inserted items of the leftmost embedding of ``pattern`` that begins at the window's first item; null if there is none."""
    end = F.aggregate(
        pattern,
        F.lit(0),
        lambda at, x: F.when(at < 0, at).otherwise(
            F.when(at == 0, F.when(F.get(window, F.lit(0)) == x, 1).otherwise(-1)).otherwise(
                F.coalesce(F.nullif(F.array_position(F.slice(window, at + 1, F.greatest(F.size(window) - at, F.lit(0))), x), F.lit(0)).cast("int") + at, F.lit(-1))
            )
        ),
    )
    return F.when(end > 0, end - F.size(pattern))


def least_deletions(pattern: Column, window: Column) -> Column:
    """Items of ``pattern`` (not its first) that must go for the rest to begin at the window's first item.

    Greedy: an item that equals the next unread one is read, any other is deleted. Null if the first items differ.
    """
    read = F.aggregate(F.slice(pattern, 2, F.greatest(F.size(pattern) - 1, F.lit(0))), F.lit(1), lambda at, x: F.when(F.get(window, at).eqNullSafe(x), at + 1).otherwise(at))
    return F.when(F.get(window, F.lit(0)) == F.get(pattern, F.lit(0)), F.size(pattern) - read)
