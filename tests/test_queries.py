"""The driver's contract: every query with SQL gives the SQL's rows on the smallest tables."""

import os

import duckdb
import pytest
from motifloom.plans import more_queries  # noqa: F401
from motifloom.plans import queries as plans

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for t in TABLES:
        p = f"{SF}/{t}.parquet"
        c.execute(f"create view {t} as select * from '{p + '/*.parquet' if os.path.isdir(p) else p}'")
    return c


@pytest.mark.parametrize("name", sorted(plans.ORACLES))
def test_query_equals_sql(spark, duck, name):
    df = plans.QUERIES[name](spark, SF)
    want = duck.sql(plans.ORACLES[name])
    columns = sorted(df.columns)
    assert columns == sorted(want.columns)
    rows = sorted(map(repr, (tuple(r[c] for c in columns) for r in df.collect())))
    assert rows == sorted(map(repr, want.project(", ".join(columns)).fetchall()))


def test_entry_runs(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).count() == 5 and set(plans.QUERIES) <= set(__spark_entry__.queries())


def test_raising_prunes_like_published(spark):
    rows = {r.setting: r for r in plans.QUERIES["q_vary_min_len"](spark, "/root/testdata/sf0.01").collect()}
    assert {r.candidates_exhaustive for r in rows.values()} == {9460}
    assert [rows[f"min_len={n}"].candidates_raising for n in (2, 4, 6, 8, 10, 12)] == [55, 805, 6260, 7345, 8255, 9150]
    rows = {r.setting: r for r in plans.QUERIES["q_vary_k"](spark, "/root/testdata/sf0.01").collect()}
    raising = [rows[f"K={s}%"].candidates_raising for s in (1, 20, 40, 60, 80, 100)]
    assert raising == sorted(raising) and raising[0] < raising[-1] == rows["K=100%"].candidates_exhaustive
