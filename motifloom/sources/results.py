"""Sinks for results."""

from __future__ import annotations

from pyspark.sql import DataFrame


def write(df: DataFrame, path: str, fmt: str = "parquet", mode: str = "overwrite") -> None:
    """Parquet, JSON, CSV (with a header), or ``noop``, which computes without writing."""
    writer = df.write.format(fmt).mode(mode)
    if fmt == "noop":
        writer.save()
    else:
        (writer.option("header", "true") if fmt == "csv" else writer).save(path)
