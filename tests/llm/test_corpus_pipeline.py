"""Every stage on a small corpus, against what each operator reports on the stage's own input."""

import random

import corpus_pipeline
from motifloom.llm import decontamination, language_id, line_dedup, simhash_dedup
from motifloom.llm.common import stored

SF = "/root/testdata/sf0.001"


def test_stages_take_effect(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    odd = spark.createDataFrame([(9001, None, "en", "s", 0), (9002, "12 34", None, "s", 5), (9003, "", "de", None, 0)], docs.schema)
    docs, tables = stored(docs.unionByName(odd)), {}
    for name, stage in corpus_pipeline.STAGES:
        out = stored(stage(spark, docs, SF))
        tables[name] = (docs, out)
        if name != "packing":
            assert out.columns == docs.columns and out.count() <= docs.count()
        docs = out
    ids = lambda df: {r.doc_id for r in df.select("doc_id").collect()}
    before, after = tables["language_id"]
    assert ids(before) - ids(after) == {r.doc_id for r in language_id.identify(before, language_id.learn(before)).collect() if r.lang_pred == "und" or r.score < 0.5} >= {9001, 9002, 9003}
    before, after = tables["line_dedup"]
    gone = {r.doc_id: r.removed_lines for r in line_dedup.deduplicate(before).collect()}
    want = {r.doc_id: "\n".join(x for k, x in enumerate(r.text.split("\n")) if k not in gone[r.doc_id]) for r in before.collect()}
    assert {r.doc_id: r.text for r in after.collect()} == want and any(gone.values())
    assert all(r.n_chars == len(r.text) for r in after.collect())
    before, after = tables["near_dedup"]
    assert ids(after) == {r.component_id for r in simhash_dedup.similar_documents(before).collect()} and after.count() == len(ids(after))
    before, after = tables["decontamination"]
    leaks = decontamination.leaks(before, spark.read.parquet(f"{SF}/benchmark.parquet"))
    assert ids(before) - ids(after) == ids(leaks)
    assert ids(tables["packing"][1]) == ids(after)


def test_run_on_an_empty_table(spark, tmp_path):
    spark.read.parquet(f"{SF}/documents.parquet").limit(0).write.parquet(f"{tmp_path}/documents.parquet")
    spark.read.parquet(f"{SF}/benchmark.parquet").write.parquet(f"{tmp_path}/benchmark.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0


def test_repeated_rows_leave_one(spark):
    docs = spark.createDataFrame([(1, "one and two", "a"), (1, "one and two", "b"), (2, "one AND two", "c"), (None, "other words here", "d")], "doc_id long, text string, fp string")
    rows = simhash_dedup.keep_one(docs).collect()
    assert sorted((r.doc_id or 0) for r in rows) == [1] or sorted((r.doc_id or 0) for r in rows) == [0, 1]


def test_similar_documents_are_found_and_others_stay(spark):
    rng, rows = random.Random(11), []
    vocabulary = [f"v{i}" for i in range(2000)]
    for d in range(60):
        base = [rng.choice(vocabulary) for _ in range(rng.randrange(120, 400))]
        rows.append((d, " ".join(base), "b"))
        if d % 2 == 0:
            copy = list(base)
            copy[rng.randrange(len(copy))] = "edited"
            rows.append((100 + d, "\n".join(copy).upper(), "c"))
        if d % 3 == 0:
            half = base[: len(base) // 2] + [rng.choice(vocabulary) for _ in range(len(base) // 2)]
            rows.append((200 + d, " ".join(half), "h"))
    rows += [(300, None, "e"), (301, "", "e"), (302, "two words", "e"), (303, "words two", "e")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, shingles string").repartition(4)
    got = {r.doc_id: r.component_id for r in simhash_dedup.similar_documents(docs).collect()}
    assert all(got[d] == d for d, _, kind in rows if kind in "bh") and got[301] == 300 and got[302] == 302 and got[303] == 303
    copies = [d for d, _, kind in rows if kind == "c"]
    assert sum(got[d] == d - 100 for d in copies) >= 0.9 * len(copies)
    kept = simhash_dedup.keep_one(docs)
    assert {r.doc_id for r in kept.collect()} == {d for d, c in got.items() if d == c} and kept.columns == docs.columns
