"""A training corpus from the documents table, in five stages.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; its rows are written as Parquet and read again before the next one
works on them. All stages but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from motifloom.llm import decontamination, language_id, line_dedup, packing, simhash_dedup
from motifloom.llm.common import settled

#: Near-duplicate stages on word shingles take five words and this similarity.
SHINGLE, SIMILARITY = 5, 0.8
#: Independent fingerprints that candidates come from.
FINGERPRINTS = 4


def keep_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 5: documents of no learned language (by code length), and those without letters, go."""
    return language_id.keep_identified(docs, language_id.learn(docs))


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 6: repeated lines go from the texts; no document goes."""
    cleaned = line_dedup.clean(docs)
    return cleaned.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else cleaned


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 7: one document of each group stays."""
    return simhash_dedup.keep_one(docs, SHINGLE, SIMILARITY, FINGERPRINTS)


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 1: documents that hold a benchmark item go."""
    return decontamination.decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet").select("item_id", "text"))


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 2: the pieces of fixed-length sequences."""
    return packing.pack(docs)


STAGES = [
    ("language_id", keep_languages),
    ("line_dedup", drop_repeated_lines),
    ("near_dedup", drop_near_copies),
    ("decontamination", drop_leaks),
    ("packing", pack_sequences),
]

#: Trees, alignments, components and packing are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on the documents of ``sf_dir``; a stage's documents go when those of the next are stored."""

    def after(k: int) -> DataFrame:
        if k == 0:
            return spark.read.parquet(f"{sf_dir}/documents.parquet")
        return settled(lambda: STAGES[k - 1][1](spark, after(k - 1), sf_dir))

    return STAGES[-1][1](spark, after(len(STAGES) - 1), sf_dir)
