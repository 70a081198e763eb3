"""Positions of one long sequence without a single-task window, and its segments."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def durable(df: DataFrame) -> DataFrame:
    """Computes ``df`` once into the shared checkpoint folder of the session (a temporary one only where none is set, on one machine)."""
    context = df.sparkSession.sparkContext
    if not context._jsc.sc().getCheckpointDir().isDefined():
        folder = context.getConf().get("spark.checkpoint.dir")
        if not folder and context.master.split("[")[0] != "local":
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        context.setCheckpointDir(folder or tempfile.mkdtemp(prefix="motifloom-"))
    return df.checkpoint(eager=True)


def global_positions(df: DataFrame, order: list[str]) -> DataFrame:
    """Adds pos, dense from 1 in ``order``. Rows are dealt by range and sorted in place; each range's offset is the
    number of rows before it, a table of one row per range."""
    parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = durable(df.repartitionByRange(parts, *order).sortWithinPartitions(*order))
    marked = dealt.withColumn("mark", F.monotonically_increasing_id())
    marked = marked.withColumn("part", F.shiftright("mark", 33)).withColumn("at", F.col("mark").bitwiseAND(F.lit((1 << 33) - 1)))
    sizes = marked.groupBy("part").agg(F.count(F.lit(1)).alias("n"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sizes.select("part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("offset"))
    return marked.join(F.broadcast(offsets), "part").withColumn("pos", F.col("offset") + F.col("at") + 1).drop("mark", "part", "at", "offset")


def segments(seq: DataFrame, size: int, halo: int) -> DataFrame:
    """(seq_id, seg, owned, items): starts seg * size + 1 .. with ``halo`` more items behind them.

    A row goes to its own segment and to those before it whose halo it is in; ``owned`` counts the positions that are
    the segment's own. One shuffle by (seq_id, seg).
    """
    seg = F.floor((F.col("pos") - 1) / size)
    earliest = F.greatest(F.lit(0), F.ceil((F.col("pos") - halo) / size) - 1)
    rows = seq.select("seq_id", F.explode(F.sequence(earliest.cast("long"), seg.cast("long"))).alias("seg"), "pos", "item")
    grouped = rows.groupBy("seq_id", "seg").agg(F.array_sort(F.collect_list(F.struct("pos", "item"))).alias("rows"))
    own = F.size(F.filter("rows", lambda r: r["pos"] <= (F.col("seg") + 1) * size))
    return grouped.select("seq_id", "seg", own.alias("owned"), F.col("rows.item").alias("items"))
