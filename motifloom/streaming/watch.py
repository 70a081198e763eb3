"""Watched patterns over a stream of items: counts that at the end of the input equal the batch frequencies.

Rows are (key, ts, ord, item); within a key, items count in order of ts and ord, however they arrive. A row waits in the state until the watermark
has passed it; only then is it put behind the items before it, and a start is judged once all positions that it can touch are
there. Rows that come behind the watermark are dropped by the engine, which counts them in its progress. State is what waits, the tail that an unfinished start may still need, at
most the longest pattern's reach, and the counts. ``finish`` judges the rest.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from motifloom.operators import kernel, mining
from motifloom.operators.errors import ErrorModel


def judge(tail: list[str], owned: int, patterns: list[tuple], model: ErrorModel) -> dict[tuple, int]:
    """Occurrences of each pattern that start in the first ``owned`` items of ``tail``."""
    local = kernel.Local(tail, model, (), owned)
    return {p: (local.state(p)[1] & local.owned).bit_count() for p in patterns}


STATE = "tail array<string>, counts array<long>, settled long, step long, wait_ts array<long>, wait_ord array<long>, wait_item array<string>"


def watch(stream: DataFrame, patterns: list[tuple], model: ErrorModel, delay: str = "10 minutes") -> DataFrame:
    """Streaming (key, pattern, n, step, rest) on every update: occurrences settled so far per key and pattern, and the items that are not
    settled yet, in order."""
    reach = max(model.reach(len(p)) for p in patterns)
    names = [mining.text_of(p) for p in patterns]

    def update(key, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        tail, counts, settled, step, *wait = state.get if state.exists else ([], [0] * len(patterns), -(1 << 62), 0, [], [], [])
        tail, counts, waiting = list(tail), list(counts), list(zip(*map(list, wait)))
        for rows in frames:
            arrived = zip((rows["ts"].astype("datetime64[us]").astype("int64")).tolist(), rows["ord"].tolist(), rows["item"].tolist())
            waiting += [r for r in arrived if r[0] > settled]
        waiting.sort()
        mark = state.getCurrentWatermarkMs() * 1000
        ready = [r for r in waiting if r[0] <= mark]
        waiting, settled = waiting[len(ready) :], max(settled, mark)
        tail += [r[2] for r in ready]
        done = max(0, len(tail) - reach)
        if done:
            found = judge(tail, done, patterns, model)
            counts = [c + found[p] for c, p in zip(counts, patterns)]
            tail = tail[done:]
        state.update((tail, counts, settled, step + 1, *(map(list, zip(*waiting)) if waiting else ([], [], []))))
        if waiting:
            state.setTimeoutTimestamp(max(waiting[0][0] // 1000, mark // 1000) + 1)
        # What could still change is not reported as settled.
        yield pd.DataFrame({"key": [key[0]] * len(names), "pattern": names, "n": counts, "step": step + 1, "rest": [tail + [r[2] for r in waiting]] * len(names)})

    shaped = stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay).select(F.col("key").cast("string").alias("key"), "ts", F.col("ord").cast("long").alias("ord"), "item")
    return shaped.groupBy("key").applyInPandasWithState(update, "key string, pattern string, n long, step long, rest array<string>", STATE, "update", GroupStateTimeout.EventTimeTimeout)


def finish(updates: DataFrame, patterns: list[tuple], model: ErrorModel) -> DataFrame:
    """(pattern, ft_freq) from all updates: each key's last one, with the starts that were waiting for more."""
    last = updates.groupBy("key", "pattern").agg(F.max_by(F.struct("n", "rest"), "step").alias("x")).select("key", "pattern", "x.n", "x.rest")
    by_name = {mining.text_of(p): p for p in patterns}

    def close(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            more = [judge(list(t), len(t), [by_name[p]], model)[by_name[p]] if len(t) else 0 for p, t in zip(f["pattern"], f["rest"])]
            yield pd.DataFrame({"pattern": f["pattern"], "n": f["n"] + more})

    return last.mapInPandas(close, "pattern string, n long").groupBy("pattern").agg(F.sum("n").alias("ft_freq"))


def top_patterns(spark: SparkSession, updates: str, k: int) -> DataFrame:
    """The ``k`` patterns settled most often so far, from the updates written below the folder ``updates``: for a periodic report."""
    rows = spark.read.parquet(updates)
    last = rows.groupBy("key", "pattern").agg(F.max_by("n", "step").alias("n"))
    return last.groupBy("pattern").agg(F.sum("n").alias("n")).orderBy(F.desc("n"), "pattern").limit(k)


def mine_windows(stream: DataFrame, model: ErrorModel, folder: str, width: str = "1 day", delay: str = "10 minutes", **options):
    """A stream writer that mines every event-time window of each key once the watermark has closed it: (begin, seq_id, rank, pattern, pattern_len,
    ft_freq) as Parquet in ``folder``, a subfolder a batch, so that a batch run again replaces its own rows. ``options`` go to ``mining.mine``."""
    rows = stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)
    closed = rows.groupBy(F.window("ts", width).alias("w"), F.col("key").cast("string").alias("key")).agg(F.array_sort(F.collect_list(F.struct("ts", "ord", "item"))).alias("rows"))

    def write(batch: DataFrame, number: int) -> None:
        name = F.concat_ws("@", F.date_format("w.start", "yyyy-MM-dd'T'HH:mm:ss"), "key")
        seq = batch.select(name.alias("seq_id"), F.posexplode("rows").alias("at", "r")).select("seq_id", (F.col("at") + 1).cast("long").alias("pos"), "r.item")
        found = mining.mine(seq, model, scope="per_sequence", **options).patterns
        found = found.select(F.to_timestamp(F.substring_index("seq_id", "@", 1)).alias("begin"), F.expr("substring(seq_id, locate('@', seq_id) + 1)").alias("seq_id"), "rank", "pattern", "pattern_len", "ft_freq")
        found.write.mode("overwrite").parquet(f"{folder}/batch={number}")

    return closed.writeStream.outputMode("append").foreachBatch(write)


def session_counts(stream: DataFrame, gap: str = "30 minutes", delay: str = "10 minutes") -> DataFrame:
    """(w, key, n) of every session: items of a key with less than ``gap`` between them."""
    rows = stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)
    return rows.groupBy(F.session_window("ts", gap).alias("w"), "key").agg(F.count(F.lit(1)).alias("n"))


def item_counts(stream: DataFrame, width: str = "1 hour", slide: str | None = None, delay: str = "10 minutes") -> DataFrame:
    """Items per tumbling or sliding event-time window."""
    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    return stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay).groupBy(window.alias("w"), "item").agg(F.count(F.lit(1)).alias("n"))
