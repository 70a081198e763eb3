"""Non-triviality and top-k over tables of patterns (one character an item)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F



def non_trivial(patterns: DataFrame) -> DataFrame:
    """Patterns (pattern, pattern_len, ft_freq) that no longer one of the same frequency contains.

    Every proper contiguous part of every pattern is looked up, not only those one item shorter: frequencies do not
    fall with the suffix.
    """
    n = F.col("pattern_len")
    at = F.flatten(F.transform(F.sequence(F.lit(1), n - 1), lambda size: F.transform(F.sequence(F.lit(1), n - size + 1), lambda i: F.struct(i.alias("i"), size.alias("size")))))
    parts = patterns.filter("pattern_len > 1").select("ft_freq", "pattern", F.explode(at).alias("p"))
    parts = parts.select("ft_freq", F.substring("pattern", F.col("p.i"), F.col("p.size")).alias("pattern")).distinct()
    return patterns.join(parts, ["ft_freq", "pattern"], "left_anti").select(*patterns.columns)


def top_k(patterns: DataFrame, k: int, min_len: int = 1, with_ties: bool = False) -> DataFrame:
    """rank, pattern, pattern_len, ft_freq of the k first by frequency, length, pattern; ``with_ties`` keeps all of the last frequency."""
    long = patterns.filter(F.col("pattern_len") >= min_len)
    order = [F.desc("ft_freq"), F.desc("pattern_len"), F.asc("pattern")]
    if with_ties:
        least = long.orderBy(*order).limit(k).agg(F.min("ft_freq").alias("least"))
        kept = long.join(F.broadcast(least), F.col("ft_freq") >= F.col("least")).drop("least")
    else:
        kept = long.orderBy(*order).limit(k)
    rank = F.row_number().over(Window.orderBy(*order))  # over at most k rows, or the ties asked for
    return kept.select(rank.alias("rank"), "pattern", "pattern_len", "ft_freq")
