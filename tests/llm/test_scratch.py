"""What the operators store on the way, and the codes of a pair's words."""

from collections import defaultdict

from motifloom.llm import common as C
from motifloom.llm import line_dedup as L
from pyspark.sql import functions as F


def test_only_the_result_stays(spark):
    """What line dedup stores on the way goes once its result is stored."""
    line = "one two three four five six"
    docs = spark.createDataFrame([(1, line), (2, f"{line}\nother words that stand alone here")], "doc_id long, text string")
    before = len(C._KEPT)
    gone = L.removed_of(docs)
    assert len(C._KEPT) == before + 1 and [r.doc_id for r in gone.collect()] == [2]
    again = C.settled(lambda: C.stored(C.stored(gone).filter("doc_id = 2")))
    assert len(C._KEPT) == before + 2 and again.count() == 1
    assert spark.conf.get("spark.sql.classic.shuffleDependency.fileCleanup.enabled") == "false"


def test_words_of_one_code_are_told_apart(spark):
    """Four words of which each two share a code: two of five words differ, which is too much."""
    words = spark.range(3000).select(F.concat(F.lit("w"), "id").alias("w"))
    by_code = defaultdict(list)
    for r in words.select("w", L.number_of(F.col("w")).alias("n")).collect():
        by_code[r.n].append(r.w)
    (p, q), (r, s) = [ws[:2] for ws in by_code.values() if len(ws) > 1][:2]
    row = spark.createDataFrame([(["a", "b", "c", p, r], ["a", "b", "c", q, s])], "x array<string>, y array<string>")
    x, y = F.col("x"), F.col("y")
    folded = row.select(L.folded(x).alias("x"), L.folded(y).alias("y")).first()
    assert folded.x == folded.y
    assert row.select(L.alike(x, y, L.folded(x), L.folded(y)).alias("z")).first().z is False


def test_fingerprints_where_the_counters_change(spark):
    sizes = (5, 8, 62, 63, 64, 65, 127, 256, L.CHUNK - 1, L.CHUNK, L.CHUNK + 1)
    texts = {n: [f"w{i * i % 7}" for i in range(n)] for n in sizes} | {-n: ["same"] * n for n in sizes}
    vocabulary = spark.createDataFrame([(w,) for w in {*texts[256], "same"}], "w string")
    hashes = {r.w: r.h for r in vocabulary.select("w", L.word_hash(F.col("w")).alias("h")).collect()}
    docs = spark.createDataFrame([(n, " ".join(ws)) for n, ws in texts.items()], "doc_id long, text string")
    got = {r.doc_id: r.sim & (2**64 - 1) for r in L.fingerprints(docs).collect()}
    for n, ws in texts.items():
        assert got[n] == sum(1 << b for b in range(64) if 2 * sum(hashes[w] >> b & 1 for w in ws) > len(ws))
