"""What the operators share: reading, text normalisation, durable cut points."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def documents(spark: SparkSession, sf_dir: str, *columns: str) -> DataFrame:
    """The documents table, pruned to ``columns`` (default: doc_id and text)."""
    return spark.read.parquet(f"{sf_dir}/documents.parquet").select(*(columns or ("doc_id", "text")))


def ascii_lower(text: Column) -> Column:
    """Lower-cases A-Z only; null becomes empty. Pure-ASCII values take the JVM's byte path."""
    text = F.coalesce(text, F.lit(""))
    return F.when(F.octet_length(text) == F.char_length(text), F.lower(text)).otherwise(F.translate(text, UPPER, LOWER))


def shared_folder(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``. Where that is unset, a temporary one on a single machine, and an error on a cluster."""
    context = spark.sparkContext
    if not context._jsc.sc().getCheckpointDir().isDefined():
        folder = context.getConf().get("spark.checkpoint.dir")
        if not folder and not context.master.split("[")[0] == "local":
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        context.setCheckpointDir(folder or tempfile.mkdtemp(prefix="motifloom-"))
    return context._jsc.sc().getCheckpointDir().get()


@contextmanager
def shuffles_dropped(spark: SparkSession) -> Iterator[None]:
    """Inside, the shuffle files of a query go when it has ended, not when the driver collects its garbage."""
    name = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(name, "false")
    spark.conf.set(name, "true")
    try:
        yield
    finally:
        spark.conf.set(name, before)


def durable(df: DataFrame) -> DataFrame:
    """Computes ``df`` once into the shared checkpoint folder and cuts its lineage there; Spark's cleaner drops it."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def stored(df: DataFrame) -> DataFrame:
    """Like ``durable`` for wide rows: compressed columns in the shared checkpoint folder."""
    spark = df.sparkSession
    if not _KEPT:
        atexit.register(forget)
    path = f"{shared_folder(spark)}/{uuid.uuid4().hex}"
    _KEPT.append((spark, path))
    with shuffles_dropped(spark):
        df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def settled(build: Callable[[], DataFrame]) -> DataFrame:
    """The stored result of ``build``; what ``stored`` has written on the way to it goes."""
    before = len(_KEPT)
    out = stored(build())
    forget(before, len(_KEPT) - 1)
    return out


#: Folders that ``stored`` has written, with their sessions.
_KEPT: list[tuple[SparkSession, str]] = []


def forget(first: int = 0, last: int | None = None) -> None:
    """Deletes what ``stored`` has written from the ``first`` to before the ``last``; all that is left at the end of the application. Results must have
    been written before."""
    for spark, path in _KEPT[first:last]:
        context = spark.sparkContext
        if context._jsc is not None and not context._jsc.sc().isStopped():
            where = context._jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(context._jsc.hadoopConfiguration()).delete(where, True)
    del _KEPT[first:last]
