"""Streaming equals batch; the table function, the aggregate, the data source, the stored index and file sources."""

from motifloom.functions import table
from motifloom.operators import bitindex, kernel, mining
from motifloom.operators.errors import ErrorModel
from motifloom.sources import generator, sequences, tables
from motifloom.streaming import watch
from pyspark.sql import functions as F

SF = "/root/testdata/sf0.001"
PATTERNS = [tuple("CE"), tuple("PSV"), tuple("VVE")]


def test_stream_equals_batch(spark, tmp_path):
    events = spark.read.parquet(f"{SF}/events.parquet").select(F.col("user_id").alias("key"), "ts", F.col("event_id").alias("ord"), F.upper(F.substring("event_type", 1, 1)).alias("item"))
    ordered = events.orderBy("ts", "ord").collect()
    for k in range(4):
        part = ordered[k * len(ordered) // 4 : (k + 1) * len(ordered) // 4]
        spark.createDataFrame(part, events.schema).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in/b{k}")
    for model in (ErrorModel.insertion(1), ErrorModel.deletion(1)):
        stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/in")
        name = f"watched_{model.kind}"
        run = watch.watch(stream, PATTERNS, model, "30 days").writeStream.outputMode("update").format("memory").queryName(name).start()
        run.processAllAvailable()
        run.stop()
        got = {r.pattern: r.ft_freq for r in watch.finish(spark.table(name), PATTERNS, model).collect()}
        want = {r.pattern: r.ft_freq for r in mining.frequencies(sequences.events_by_user(spark, SF), PATTERNS, model).collect()}
        assert got == want


def test_table_function_and_aggregate(spark):
    table.register(spark)
    seq = sequences.events_by_user(spark, SF)
    seq.createOrReplaceTempView("user_items")
    got = spark.sql("SELECT * FROM mine_patterns(TABLE(SELECT * FROM user_items), 'insertion', 1, 2, 2, 3)").collect()
    want = mining.mine(seq, ErrorModel.insertion(1), min_len=2, k=2, min_freq=3, scope="per_sequence").patterns.collect()
    assert sorted(map(tuple, got)) == sorted(map(tuple, want)) and got
    each = seq.groupBy("seq_id").agg(table.frequency_of("CE", ErrorModel.insertion(1))("pos", "item").alias("n"))
    assert each.agg(F.sum("n")).first()[0] == mining.frequencies(seq, [tuple("CE")], ErrorModel.insertion(1)).first().ft_freq


def test_generator(spark):
    spark.dataSource.register(generator.PlantedSequence)
    seq = spark.read.format("planted_sequence").options(length="2000", items="5", motif="ABCDEABCDE", every="100").load()
    best = mining.mine(seq, ErrorModel.insertion(1), min_len=10, k=1, min_freq=10).patterns.first()
    assert best.pattern == "ABCDEABCDE" and best.ft_freq >= 15


def test_stored_index_and_files(spark, tmp_path):
    seq = sequences.from_string(spark, "ABCDABCACDEEABCCDEAC")
    bitindex.save(bitindex.build(seq, 64), f"{tmp_path}/index")
    assert {r.item: r.freq for r in bitindex.item_frequency(bitindex.load(spark, f"{tmp_path}/index", ["A", "C"])).collect()} == {"A": 5, "C": 6}
    (tmp_path / "s.txt").write_text("A\nB\nA\n")
    assert [r.item for r in tables.read_sequence(spark, f"{tmp_path}/s.txt").orderBy("ord").collect()] == ["A", "B", "A"]
    holes = spark.createDataFrame([("s", 1, "A"), ("s", 2, None)], "seq_id string, pos long, item string")
    assert sequences.prepared(holes, "drop").count() == 1 and sequences.prepared(holes, "symbol").collect()[1].item == "?"


def test_alphabets_beyond_letters(spark):
    seq = sequences.brand_flow(spark, SF)
    got = mining.mine(seq, ErrorModel.exact(), min_len=1, k=3, min_freq=5, max_len=2, scope="pooled", segment=4096).patterns.collect()
    assert len(got) == 3 and all(r.ft_freq >= 5 for r in got)
    assert kernel.non_trivial({("A", "B"): 2, ("A",): 2, ("B",): 3}) == {("A", "B"): 2, ("B",): 3}
