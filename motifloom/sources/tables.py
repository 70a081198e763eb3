"""Reading the given tables and sequences in common formats; columns are pruned where they are read."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def load(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """A table of ``sf_dir``, pruned to ``columns`` if any are named."""
    table = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return table.select(*columns) if columns else table


def read_sequence(spark: SparkSession, path: str, fmt: str = "text", item: str = "value", order: str | None = None) -> DataFrame:
    """(seq_id, ord, item) from text (one item a line), CSV with a header, JSON or Parquet. Without an order column the file order counts."""
    raw = spark.read.format(fmt).options(**({"header": "true"} if fmt == "csv" else {})).load(path)
    place = F.col(order) if order else F.monotonically_increasing_id()
    return raw.select(F.lit("all").alias("seq_id"), place.alias("ord"), F.col(item).cast("string").alias("item"))
