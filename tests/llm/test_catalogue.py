"""One query per operator; those with SQL give the SQL's rows on the smallest tables, the others a row per document or none twice."""

import os
import re

import duckdb
import pytest
from motifloom.llm import catalogue

SF = "/root/testdata/sf0.001"


def test_one_query_per_operator():
    assert sorted(int(re.match(r"op(\d+)_", n)[1]) for n in catalogue.QUERIES) == list(range(1, 11)) and set(catalogue.ORACLES) <= set(catalogue.QUERIES)


@pytest.mark.parametrize("name", sorted(catalogue.ORACLES))
def test_query_equals_sql(spark, name):
    duck, p = duckdb.connect(), f"{SF}/documents.parquet"
    duck.execute(f"create view documents as select * from '{p + '/*.parquet' if os.path.isdir(p) else p}'")
    df, want = catalogue.QUERIES[name](spark, SF), duck.sql(catalogue.ORACLES[name])
    columns = sorted(df.columns)
    assert columns == sorted(want.columns)
    rows = sorted(map(repr, (tuple(r[c] for c in columns) for r in df.collect())))
    assert rows == sorted(map(repr, want.project(", ".join(columns)).fetchall()))


@pytest.mark.parametrize("name", ["op3_suffix_tree_lm", "op4_token_counts", "op5_language_id", "op6_line_dedup", "op7_simhash_dedup", "op8_pii"])
def test_a_row_per_document(spark, name):
    ids = [r.doc_id for r in catalogue.QUERIES[name](spark, SF).select("doc_id").collect()]
    assert len(ids) == len(set(ids)) == 200
