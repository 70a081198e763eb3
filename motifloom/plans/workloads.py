"""The published experiments on the given tables: one row per setting, with candidates of the searches and their ratio."""

from __future__ import annotations

import time
from collections.abc import Iterable, Iterator
from typing import NamedTuple

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from motifloom.operators import kernel, mining
from motifloom.operators.errors import ErrorModel
from motifloom.plans import oracle
from motifloom.sources import sequences

SCHEMA = (
    "setting string, seq_len long, alphabet int, tolerance int, min_len int, k long, max_k long, candidates_exhaustive long, candidates_raising long, "
    "candidates_banded long, ratio_raising double, top_freq long"
)
SECONDS = ", seconds_exhaustive double, seconds_raising double"


def compare(packed: DataFrame, settings: list[tuple[str, str, int, int, int, float]], min_freq: int = 10, kind: str = "insertion", max_len: int | None = None, timed: bool = False) -> DataFrame:
    """Settings are (name, seq_id, tolerance, min_len, k, share of max_k); k counts if the share is 0. Each is one task's work on a packed sequence.
    ``timed`` adds the seconds of two searches, which differ from run to run."""
    spark = packed.sparkSession
    rows = spark.createDataFrame(settings, "setting string, seq_id string, tolerance int, min_len int, k int, share double")
    joined = rows.join(packed, "seq_id").repartition(len(settings), "setting").select("setting", "items", "tolerance", "min_len", "k", "share")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for setting, items, tolerance, min_len, k, share in zip(*(c.to_pylist() for c in b.columns)):
                model = ErrorModel(kind, tolerance)
                begin = time.perf_counter()
                found, rounds = kernel.exhaustive(kernel.Local(items, model), min_freq, max_len)
                best = kernel.top_of(found, min_len, len(found))
                middle = time.perf_counter()
                k = k if not share else max(1, round(share * len(best)))
                _, raised = kernel.raising(kernel.Local(items, model), min_len, k, min_freq, max_len)
                end = time.perf_counter()
                _, banded = kernel.banded(kernel.Local(items, model), min_len, k, min_freq, max_len)
                n, r, x = (sum(q.candidates for q in p) for p in (rounds, raised, banded))
                out.append((setting, len(items), len(set(items)), tolerance, min_len, k, len(best), n, r, x, r / n if n else None, best[0][1] if best else None, middle - begin, end - middle))
            types = [pa.string(), pa.int64(), *[pa.int32()] * 3, *[pa.int64()] * 5, pa.float64(), pa.int64(), *[pa.float64()] * 2 * timed]
            columns = list(zip(*out)) or [[]] * len(types)
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types)], names=[x.split()[0] for x in schema.split(", ")])

    schema = SCHEMA + SECONDS * timed
    return joined.mapInArrow(run, schema)


def packed(sequences_by_id: Iterable[tuple[str, DataFrame]]) -> DataFrame:
    return mining.packed(sequences.union_all([s.withColumn("seq_id", F.lit(name)) for name, s in sequences_by_id]))


def vary_length(spark: SparkSession, sf_dir: str, lengths: tuple = (1000, 2000, 3000, 4000, 5000), tolerance: int = 2) -> DataFrame:
    own = packed([(f"L={n}", sequences.events_planted(spark, sf_dir, n, 10, max(20, n // 20))) for n in lengths])
    return compare(own, [(f"L={n}", f"L={n}", tolerance, 8, 5, 0.0) for n in lengths])


def vary_alphabet(spark: SparkSession, sf_dir: str, first: int = 2000, tolerance: int = 2, planted: bool = True) -> DataFrame:
    own = packed([(f"E={5 * b}", sequences.events_planted(spark, sf_dir, first, 10, 100, b) if planted else sequences.events_widened(spark, sf_dir, first, b)) for b in range(1, 7)])
    return compare(own, [(f"E={5 * b}", f"E={5 * b}", tolerance, 8 if planted else 3, 5, 0.0) for b in range(1, 7)])


def vary_tolerance(spark: SparkSession, sf_dir: str, first: int = 2000, tolerances: tuple = (0, 1, 2, 3, 4)) -> DataFrame:
    return compare(packed([("p", sequences.events_planted(spark, sf_dir, first, 10, 100))]), [(f"d={d}", "p", d, 8, 5, 0.0) for d in tolerances])


def vary_deletions(spark: SparkSession, sf_dir: str, first: int = 1000, tolerances: tuple = (0, 1)) -> DataFrame:
    return compare(packed([("p", sequences.events_global(spark, sf_dir, first))]), [(f"d={d}", "p", d, 3, 5, 0.0) for d in tolerances], kind="deletion")


def vary_min_len(spark: SparkSession, sf_dir: str, first: int = 2000, lengths: tuple = (2, 4, 6, 8, 10, 12)) -> DataFrame:
    return compare(packed([("p", sequences.events_planted(spark, sf_dir, first, 14, 100))]), [(f"min_len={n}", "p", 2, n, 5, 0.0) for n in lengths])


def vary_k(spark: SparkSession, sf_dir: str, first: int = 2000, shares: tuple = (0.01, 0.2, 0.4, 0.6, 0.8, 1.0)) -> DataFrame:
    return compare(packed([("p", sequences.events_planted(spark, sf_dir, first, 14, 100))]), [(f"K={round(100 * s)}%", "p", 2, 8, 0, s) for s in shares])


class Experiment(NamedTuple):
    """``runs``: name -> (length, alphabet factor, tolerance) of a sticky sequence; ``settings`` as ``compare`` takes them, without the tolerance."""

    runs: dict[str, tuple[int, int, int]]
    settings: list[tuple[str, str, int, int, float]]
    kind: str = "insertion"
    max_len: int = 64


#: The five published sweeps, and the third one's twin with deletions (short patterns: any deleted items may follow an item).
EXPERIMENTS = {
    "exp1_length": Experiment({f"L={n}": (n, 1, 2) for n in (1000, 2000, 3000, 4000, 5000)}, [(f"L={n}", f"L={n}", 8, 5, 0.0) for n in (1000, 2000, 3000, 4000, 5000)]),
    "exp2_alphabet": Experiment({f"E={5 * b}": (2000, b, 2) for b in range(1, 7)}, [(f"E={5 * b}", f"E={5 * b}", 8, 5, 0.0) for b in range(1, 7)]),
    "exp3_tolerance": Experiment({f"d={d}": (2000, 1, d) for d in range(5)}, [(f"d={d}", f"d={d}", 8, 5, 0.0) for d in range(5)]),
    "exp3_deletions": Experiment({f"d={d}": (500, 1, d) for d in range(4)}, [(f"d={d}", f"d={d}", 5, 5, 0.0) for d in range(4)], "deletion", 7),
    "exp4_min_len": Experiment({"s": (2000, 1, 2)}, [(f"min_len={n}", "s", n, 5, 0.0) for n in (10, 20, 30, 40, 45, 50)]),
    "exp5_k": Experiment({"s": (2000, 1, 2)}, [(f"K={round(100 * x)}%", "s", 8, 0, x) for x in (0.01, 0.2, 0.4, 0.6, 0.8, 1.0)]),
}


def experiment(spark: SparkSession, sf_dir: str, name: str, timed: bool = False) -> DataFrame:
    e = EXPERIMENTS[name]
    own = packed([(run, sequences.events_sticky(spark, sf_dir, first, b=b)) for run, (first, b, _) in e.runs.items()])
    return compare(own, [(s, run, e.runs[run][2], min_len, k, share) for s, run, min_len, k, share in e.settings], kind=e.kind, max_len=e.max_len, timed=timed)


def full_search(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """What a full search of each setting generates and finds: the part that SQL can express."""
    return experiment(spark, sf_dir, name).select("setting", "seq_len", "alphabet", "tolerance", "min_len", "k", "max_k", F.col("candidates_exhaustive").alias("candidates"), "top_freq")


def full_search_sql(name: str) -> str:
    e = EXPERIMENTS[name]
    return oracle.measured([(run, oracle.sticky(first, b=b), d) for run, (first, b, d) in e.runs.items()], e.settings, 10, e.kind, e.max_len)


def pruning(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Candidates of the three searches and the published ratio."""
    return experiment(spark, sf_dir, name).select("setting", "candidates_exhaustive", "candidates_raising", "candidates_banded", F.round("ratio_raising", 6).alias("ratio_raising"))


def motif_agreement(spark: SparkSession, sf_dir: str, tolerances: tuple = (0, 2), min_len: int = 8, min_freq: int = 3, k: int = 2) -> DataFrame:
    """Planted motif against what is mined with and without tolerance: best share of it that a found pattern holds in order."""
    motif = sequences.events_global(spark, sf_dir, 10).agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("pos", "item"))), lambda x: x["item"]), "").alias("motif"))
    seq, out = sequences.events_planted(spark, sf_dir, 500, 10, 50), []
    for kind in ("insertion", "deletion"):
        for d in tolerances:
            found = mining.mine(seq, ErrorModel(kind, d), min_len=min_len, min_freq=min_freq, k=k, strategy="banded", max_len=12).patterns
            out.append(found.select(F.lit(kind).alias("kind"), F.lit(d).alias("tolerance"), "pattern", "pattern_len", "ft_freq"))
    scored = sequences.union_all(out).crossJoin(F.broadcast(motif))
    return scored.withColumn("agreement", F.round(1 - F.levenshtein("pattern", "motif") / F.greatest(F.length("pattern"), F.length("motif")), 6)).drop("motif")
