"""Queries against their SQL on inputs that the given small tables do not hold."""

import duckdb
import pyarrow as pa
import pyarrow.parquet as pq
from motifloom.plans import more_queries  # noqa: F401
from motifloom.plans import queries as plans


def same_as_sql(spark, folder, name, table):
    df = plans.QUERIES[name](spark, str(folder))
    duck = duckdb.connect()
    duck.execute(f"create view {table} as select * from '{folder}/{table}.parquet'")
    want = duck.sql(plans.ORACLES[name]).project(", ".join(df.columns)).fetchall()
    assert sorted(map(tuple, df.collect())) == sorted(want)
    return want


def test_lines_keep_their_numbers(spark, tmp_path):
    """A line's own number at its ends is text; only spaces go."""
    text = "  0 first 0 \n1 second 1\n  spaced  \n3\n\n 5 last"
    pq.write_table(pa.table({"doc_id": pa.array([1, 2], pa.int64()), "text": [text, None]}), tmp_path / "documents.parquet")
    want = same_as_sql(spark, tmp_path, "q_document_lines", "documents")
    assert ("0 first 0", "1 second 1", 1) in want


def test_bigrams_of_the_sql_s_events(spark, tmp_path):
    """The SQL counts pairs of the first 100,000 events in time; later ones are numbered, not counted."""
    n = 100_003
    kinds = ["view"] * 99_999 + ["click", "error", "signup", "purchase"]
    backwards = range(n - 1, -1, -1)
    events = {"event_id": pa.array(backwards, pa.int64()), "ts": pa.array([i // 7 for i in backwards], pa.timestamp("us")), "event_type": [kinds[i] for i in backwards]}
    pq.write_table(pa.table(events), tmp_path / "events.parquet")
    assert sorted(same_as_sql(spark, tmp_path, "q_bigrams", "events")) == [("V", "C", 1), ("V", "V", 99_998)]


def test_word_operations_of_the_given_events(spark, tmp_path):
    """The operations are those on the table's own bit index: its items, segments and words."""
    n = 2500
    kinds = ["view"] * 2000 + ["click"] * 500  # view in segments 0 and 1, click in 1 and 2
    events = {"event_id": pa.array(range(n), pa.int64()), "ts": pa.array(range(n), pa.timestamp("us")), "event_type": kinds}
    pq.write_table(pa.table(events), tmp_path / "events.parquet")
    want = same_as_sql(spark, tmp_path, "q_word_operations", "events")
    assert len(want) == 2 * 16 and ("C", "insertion", "direct", 2, 32, 96, 96, 96, 0, 54) in want
