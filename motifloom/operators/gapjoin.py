"""Mining by rows instead of bits: (pattern, start, end) of leftmost embeddings, extended by joins on positions.

For sparse patterns, large alphabets and long sequences without a bound on pattern length: a row per live start, and live starts shrink
with every level. Only built-in operators: the gap a row may still spend is unrolled into positions, so each extension is an equi-join.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from motifloom.operators.positions import durable


def repeating_by_rows(seq: DataFrame, tolerance: int, min_freq: int, max_len: int) -> DataFrame:
    """pattern, pattern_len, ft_freq of all repeating patterns under insertion (one-character items)."""
    items = seq.select("seq_id", "pos", "item")
    live = items.select("seq_id", F.col("item").alias("pattern"), F.col("pos").alias("start"), F.col("pos").alias("stop"))
    found = None
    for n in range(1, max_len + 1):
        counts = live.groupBy("pattern").agg(F.count(F.lit(1)).alias("ft_freq")).filter(F.col("ft_freq") >= min_freq)
        counts = durable(counts.select("pattern", F.lit(n).alias("pattern_len"), "ft_freq"))
        found = counts if found is None else found.unionByName(counts)
        if n == max_len or counts.isEmpty():
            return found
        kept = live.join(counts.select("pattern"), "pattern", "left_semi")
        furthest = F.col("start") + n + tolerance  # the last position that keeps the insertions within tolerance
        ahead = kept.select("seq_id", "pattern", "start", F.explode(F.sequence(F.col("stop") + 1, furthest)).alias("pos"))
        grown = ahead.join(items, ["seq_id", "pos"]).groupBy("seq_id", F.concat("pattern", "item").alias("pattern"), "start").agg(F.min("pos").alias("stop"))
        live = durable(grown)
    return found
