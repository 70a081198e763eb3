"""Measures of a search: candidates, pruning, agreement with the exact result, word operations of the recurrences."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def candidates(rounds: DataFrame) -> DataFrame:
    """Generated candidates: every application of the generation step, the root's included."""
    return rounds.agg(F.coalesce(F.sum("candidates"), F.lit(0)).alias("candidates"))


def pruning_ratio(raising: DataFrame, exhaustive: DataFrame) -> DataFrame:
    a, b = candidates(raising).withColumnRenamed("candidates", "pruned"), candidates(exhaustive)
    return a.crossJoin(b).select((F.col("pruned") / F.col("candidates")).alias("ratio"))


def difference(a: DataFrame, b: DataFrame) -> DataFrame:
    """Patterns with frequencies that only one of two results has."""
    fields = ["pattern", "ft_freq"]
    left = a.select(*fields).exceptAll(b.select(*fields)).withColumn("only_in", F.lit("first"))
    return left.unionByName(b.select(*fields).exceptAll(a.select(*fields)).withColumn("only_in", F.lit("second")))


def word_operations(kind: str, planes: str, tolerance: int, length: int) -> dict[str, int]:
    """Shifts, ANDs, ORs and complements that a recurrence takes to add one item to a pattern of ``length`` items."""
    d, n = tolerance, tolerance + 1
    if kind == "insertion":
        if planes == "direct":
            return {"shift": n, "and": n, "or": d * n // 2, "not": 0, "bits_shifted": sum(length + e for e in range(n))}
        return {"shift": n, "and": n, "or": d, "not": 0, "bits_shifted": length + d}
    tail = length  # items of the new pattern's tail
    if planes == "direct":
        middle = sum(1 for e in range(1, n) if e < tail)
        return {"shift": 1 + 2 * middle, "and": 1 + 2 * middle, "or": middle, "not": 1 + (d >= tail), "bits_shifted": tail - 1 + sum(2 * (tail - e) - 1 for e in range(1, n) if e < tail)}
    live = sum(1 for e in range(n) if e < tail)
    return {"shift": live, "and": live, "or": max(0, live - 1), "not": 0, "bits_shifted": sum(tail - 1 - e for e in range(n) if e < tail)}
