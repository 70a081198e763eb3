"""Exact duplicate removal by skew-safe combining.

Copies are merged three times: inside each task (map-side partial aggregation), then among the tasks that
share a salt, then among the salts. Every one of these merges groups by the digest *and* the whole
normalised text, so equality is decided on content; the digest only makes the comparison cheap. However
large a group is, a merge receives at most one row per task, and the last one at most ``salts`` rows.

Defined results: null text equals the empty text; rows that repeat a doc_id are separate members of their
group and are all marked like that doc_id; a null doc_id loses to any other; an empty table gives no rows;
other columns of the input are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from motifloom.llm.common import ascii_lower, documents, durable

SALTS = 16


def winners(docs: DataFrame, normalised: Column, salts: int = SALTS) -> DataFrame:
    """(digest, keep_id, group_size): one row per distinct normalised text."""
    rows = docs.select("doc_id", normalised.alias("content")).select(
        "doc_id", "content", F.unhex(F.sha2("content", 256)).alias("digest"), F.pmod(F.spark_partition_id(), F.lit(salts)).alias("salt")
    )
    salted = rows.groupBy("digest", "content", "salt").agg(F.max("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("n"))
    merged = salted.groupBy("digest", "content").agg(F.max("keep_id").alias("keep_id"), F.sum("n").alias("n"))
    by_digest = merged.groupBy("digest").agg(
        F.max("keep_id").alias("keep_id"), F.sum("n").alias("group_size"), F.count(F.lit(1)).alias("contents")
    )
    # Members are found again by digest below, which is only right while one digest means one content.
    sound = F.when(F.col("contents") == 1, F.col("group_size")).otherwise(
        F.raise_error(F.lit("two different texts share a SHA-256 digest")).cast("long")
    )
    return by_digest.select("digest", "keep_id", sound.alias("group_size"))


def exact_duplicates(docs: DataFrame, salts: int = SALTS) -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept, text_sha256."""
    text = ascii_lower(F.col("text"))
    best = durable(winners(docs, text, salts))
    members = docs.select("doc_id", F.unhex(F.sha2(text, 256)).alias("digest"))
    return members.join(best, "digest").select(
        "doc_id",
        "keep_id",
        "group_size",
        F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"),
    )


def op10_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_duplicates(documents(spark, sf_dir))


SQL = """
WITH t AS (
  SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS body
  FROM documents
), g AS (SELECT body, max(doc_id) AS keep_id, count(*) AS group_size FROM t GROUP BY body)
SELECT t.doc_id, g.keep_id, CAST(g.group_size AS BIGINT) AS group_size, t.doc_id = g.keep_id AS kept, sha256(t.body) AS text_sha256
FROM t JOIN g ON t.body = g.body
"""
