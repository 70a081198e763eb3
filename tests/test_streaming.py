"""Order and lateness of streams, windows and periodic reports."""

import datetime as dt

import pytest
from motifloom.operators import kernel, mining
from motifloom.operators.errors import ErrorModel
from motifloom.plans import queries as plans
from motifloom.plans import workloads
from motifloom.sources import sequences
from motifloom.streaming import watch

SCHEMA = "key string, ts timestamp, ord long, item string"
BEGIN = dt.datetime(2024, 1, 1)


def at(minute, item, key="k"):
    return (key, BEGIN + dt.timedelta(minutes=minute), minute, item)


def feed(spark, folder, batches):
    for k, rows in enumerate(batches):
        spark.createDataFrame(rows, SCHEMA).coalesce(1).write.mode("append").parquet(f"{folder}/b{k}")
    return spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(folder))


def watched(spark, stream, patterns, name, delay="10 minutes"):
    run = watch.watch(stream, patterns, ErrorModel.exact(), delay).writeStream.outputMode("update").format("memory").queryName(name).start()
    run.processAllAvailable()
    run.stop()
    return {r.pattern: r.ft_freq for r in watch.finish(spark.table(name), patterns, ErrorModel.exact()).collect()}


def test_rows_of_a_later_batch_take_their_place(spark, tmp_path):
    stream = feed(spark, tmp_path / "in", [[at(0, "A"), at(2, "C")], [at(1, "B"), at(3, "D")], [at(60, "X")], [at(61, "A"), at(62, "B")]])
    assert watched(spark, stream, [("A", "B"), ("C", "D"), ("B", "C")], "places") == {"AB": 2, "CD": 1, "BC": 1}


def test_rows_behind_the_watermark_are_dropped(spark, tmp_path):
    stream = feed(spark, tmp_path / "in", [[at(0, "A"), at(2, "C")], [at(60, "X")], [at(61, "Y")], [at(1, "B"), at(62, "Z")], [at(200, "E")]])
    assert watched(spark, stream, [("A", "C"), ("A", "B"), ("X", "Y", "Z")], "lateness") == {"AC": 1, "AB": 0, "XYZ": 1}


def test_windows_sessions_and_reports(spark, tmp_path):
    rows = [at(60 * h + m, "AB"[m % 2], f"k{h % 2}") for h in range(4) for m in range(12)]
    stream = feed(spark, tmp_path / "in", [rows, [at(6000, "Z")], [at(9000, "Z")]])
    run = watch.mine_windows(stream, ErrorModel.exact(), str(tmp_path / "mined"), "1 hour", min_len=2, k=1, min_freq=2).option("checkpointLocation", str(tmp_path / "c1")).start()
    run.processAllAvailable()
    run.stop()
    got = sorted((r.seq_id, r.pattern, r.ft_freq) for r in spark.read.parquet(str(tmp_path / "mined")).collect())
    one = mining.mine(sequences.from_string(spark, "AB" * 6), ErrorModel.exact(), min_len=2, k=1, min_freq=2).patterns.first()
    assert got == sorted((f"k{h % 2}", one.pattern, one.ft_freq) for h in range(4))
    run = watch.session_counts(stream, "30 minutes").writeStream.outputMode("append").format("memory").queryName("sessions").start()
    run.processAllAvailable()
    run.stop()
    assert sorted(r.n for r in spark.table("sessions").collect())[-4:] == [12] * 4
    run = watch.watch(stream, [("A", "B"), ("B", "B")], ErrorModel.exact()).writeStream.outputMode("append").outputMode("update").foreachBatch(lambda b, k: b.write.mode("overwrite").parquet(f"{tmp_path}/updates/batch={k}")).option("checkpointLocation", str(tmp_path / "c2")).start()
    run.processAllAvailable()
    run.stop()
    top = watch.top_patterns(spark, f"{tmp_path}/updates", 1).first()
    assert top.pattern == "AB" and top.n >= 20


def test_texts_of_patterns_are_distinct():
    patterns = [("a", "b"), ("ab",), ("a b",), ("a", "b", "c"), ("ab", "c"), ("a b", "c"), ("a", "b c"), ("ab c",), ("a\\", "b c"), ("a\\ b", "c"), ("",), ("", "")]
    assert len({mining.text_of(p) for p in patterns}) == len(patterns) and mining.text_of(("a", "b")) == "ab" and mining.text_of(("aa", "b")) == "aa b"


def test_the_guard_holds_in_every_layout(spark):
    seq = sequences.events_global(spark, "/root/testdata/sf0.001", 500)
    for segment in (1 << 16, 256):
        with pytest.raises(Exception, match="more than 10 candidates"):
            mining.mine(seq, ErrorModel.insertion(1), min_len=3, k=5, min_freq=10, max_candidates=10, segment=segment).patterns.collect()
    calls = []

    class Counting(kernel.Local):
        def expand(self, patterns):
            calls.append(len(patterns))
            return super().expand(patterns)

    with pytest.raises(kernel.TooMany):
        kernel.exhaustive(Counting(list("ABCDEFGHIJ" * 3), ErrorModel.exact()), 2, max_candidates=50)
    assert calls == [1]


def test_published_shapes(spark):
    """Pruning grows with length and tolerance; it vanishes towards the longest patterns and with all patterns asked for."""
    ratios = {name: [r.ratio_raising for r in workloads.experiment(spark, "/root/testdata/sf0.01", name).orderBy("seq_len", "tolerance", "min_len", "k").collect()] for name in workloads.EXPERIMENTS}
    length, tolerance, least, share = (ratios[f"exp{k}"] for k in ("1_length", "3_tolerance", "4_min_len", "5_k"))
    assert length[0] > 0.6 and length[-1] < 0.2 and all(a >= b - 0.01 for a, b in zip(length, length[1:]))
    assert tolerance == sorted(tolerance, reverse=True) and tolerance[-1] < 0.25
    assert least == sorted(least) and least[0] < 0.55 and least[-1] == 1.0
    assert share == sorted(share) and share[0] < 0.4 and share[-1] == 1.0
    assert all(0 < x <= 1 for x in ratios["exp2_alphabet"])
    full = plans.QUERIES["q_exp4_min_len"](spark, "/root/testdata/sf0.01").collect()
    assert {r.min_len: r.max_k for r in full}[50] < 5 and len({r.candidates for r in full}) == 1
