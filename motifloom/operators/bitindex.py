"""The bit index: one bit sequence per item and segment, built in one scan and one shuffle with built-in functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from motifloom.functions import bits as B


def build(seq: DataFrame, segment: int = 65_536) -> DataFrame:
    """(seq_id, seg, item, words): words are dense; bits of one word are combined before the shuffle."""
    at = F.col("pos") - 1
    each = seq.select("seq_id", F.floor(at / segment).alias("seg"), "item", F.floor(F.pmod(at, F.lit(segment)) / 64).cast("int").alias("word"), F.expr("shiftleft(1L, cast(63 - pmod(pos - 1, 64) as int))").alias("bit"))
    words = each.groupBy("seq_id", "seg", "item", "word").agg(F.bit_or("bit").alias("bits"))
    sparse = words.groupBy("seq_id", "seg", "item").agg(F.map_from_entries(F.collect_list(F.struct("word", "bits"))).alias("w"))
    dense = F.transform(F.sequence(F.lit(0), F.lit(segment // 64 - 1)), lambda i: F.coalesce(F.element_at("w", i), F.lit(0).cast("long")))
    return sparse.select("seq_id", "seg", "item", dense.alias("words"))


def save(index: DataFrame, path: str) -> None:
    """Parquet by item, so that a reader of some items scans those alone."""
    index.write.mode("overwrite").partitionBy("item").parquet(path)


def load(spark: SparkSession, path: str, items: list[str] | None = None) -> DataFrame:
    index = spark.read.parquet(path)
    return index.filter(F.col("item").isin(items)) if items else index


def item_frequency(index: DataFrame) -> DataFrame:
    return index.groupBy("item").agg(F.sum(B.popcount(F.col("words"))).alias("freq"))


def one_segment(index: DataFrame, nbits: int) -> DataFrame:
    """(seq_id, marks: item -> words) of sequences of one segment, words cut to ``nbits`` positions."""
    cut = F.slice("words", 1, B.n_words(nbits))
    return index.groupBy("seq_id").agg(F.map_from_entries(F.collect_list(F.struct("item", cut.alias("words")))).alias("marks"))


def marks_of(items: str, nbits: int) -> list:
    """Columns of the marks of each item of a pattern; items that do not occur have none."""
    return [F.coalesce(F.try_element_at("marks", F.lit(x)), B.constant(0, nbits)) for x in items]
