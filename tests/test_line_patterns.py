"""The line query's fault-tolerant frequencies against the definition: embeddings of two and three lines with one insertion in all."""

from collections import Counter
from itertools import combinations

import duckdb
import pyarrow as pa
import pyarrow.parquet as pq
from motifloom.plans import queries as plans


def test_short_patterns_of_lines_with_one_insertion(spark, tmp_path):
    texts = {1: "a\nx\nb\nc\na\nb", 2: "a\na\na", 3: "b\n\n  a \nx\nx\nb", 4: "alone", 5: None, 6: "a\nb\ny\nc", None: "n\nm\na"}
    pq.write_table(pa.table({"doc_id": pa.array(texts, pa.int64()), "text": list(texts.values())}), tmp_path / "documents.parquet")
    want = Counter()
    for text in texts.values():
        lines = [x.strip(" ") for x in (text or "").split("\n") if x.strip(" ")]
        for i in range(len(lines)):
            ends = [p for m in (1, 2) for p in combinations(range(i + 1, len(lines)), m) if p[-1] - i <= m + 1]
            want.update({(lines[i], "\n".join(lines[j] for j in p)) for p in ends})
    got = {(r.item, r.following): r.n for r in plans.QUERIES["q_document_lines"](spark, str(tmp_path)).collect()}
    assert got == want and got["a", "b"] == 3 and got["a", "b\nc"] == 2 and got["a", "a"] == 2
    duck = duckdb.connect()
    duck.execute(f"create view documents as select * from '{tmp_path}/documents.parquet'")
    assert {(a, b): n for a, b, n in duck.sql(plans.ORACLES["q_document_lines"]).project("item, following, n").fetchall()} == want
