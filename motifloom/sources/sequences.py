"""Builders of sequences: ordinary tables become (seq_id, pos, item), positions dense from 1."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from motifloom.operators.positions import global_positions
from motifloom.sources.tables import load

#: One character per item number, in order; never a character that SQL patterns give a meaning to.
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz"


def from_string(spark: SparkSession, text: str, seq_id: str = "all") -> DataFrame:
    return spark.createDataFrame([(seq_id, i + 1, c) for i, c in enumerate(text)], "seq_id string, pos long, item string")


def prepared(df: DataFrame, null_policy: str = "error", symbol: str = "?") -> DataFrame:
    """Null items break adjacency silently, so they are an error, dropped, or a symbol of their own."""
    if null_policy == "drop":
        return df.filter("item is not null")
    if null_policy == "symbol":
        return df.withColumn("item", F.coalesce("item", F.lit(symbol)))
    if null_policy != "error":
        raise ValueError(f"unknown null policy {null_policy!r}")
    return df.withColumn("item", F.when(F.col("item").isNull(), F.raise_error(F.lit("null item in a sequence"))).otherwise(F.col("item")))


def numbered(df: DataFrame, order: list[str], first: int | None = None) -> DataFrame:
    """One global sequence. A prefix of ``first`` items is a top-n, small by its own bound; otherwise positions are dealt by range."""
    if first is None:
        return global_positions(df, order)
    return df.orderBy(*order).limit(first).withColumn("pos", F.row_number().over(Window.orderBy(*order)).cast("long"))


def partitioned(df: DataFrame, key: str, order: list[str]) -> DataFrame:
    return df.withColumn("seq_id", F.col(key).cast("string")).withColumn("pos", F.row_number().over(Window.partitionBy("seq_id").orderBy(*order)).cast("long"))


def shaped(df: DataFrame, item: Column) -> DataFrame:
    seq = F.col("seq_id") if "seq_id" in df.columns else F.lit("all")
    return df.select(seq.alias("seq_id"), "pos", item.alias("item"))


def initial(kind: Column) -> Column:
    """Upper-case first letter: distinct for the five event types."""
    return F.upper(F.substring(kind, 1, 1))


def events_global(spark: SparkSession, sf_dir: str, first: int | None = None) -> DataFrame:
    events = load(spark, sf_dir, "events", "event_id", "ts", "event_type")
    return shaped(numbered(events, ["ts", "event_id"], first), initial(F.col("event_type")))


def letter(number: Column) -> Column:
    return F.substring(F.lit(ALPHABET), (number + 1).cast("int"), F.lit(1))


def type_number(kind: Column) -> Column:
    return F.array_position(F.array(*[F.lit(x) for x in ("click", "error", "purchase", "signup", "view")]), kind).cast("int") - 1


def events_widened(spark: SparkSession, sf_dir: str, first: int, b: int) -> DataFrame:
    """Five event types times ``user_id mod b``: 5 b items."""
    events = load(spark, sf_dir, "events", "event_id", "ts", "event_type", "user_id")
    return shaped(numbered(events, ["ts", "event_id"], first), letter(type_number(F.col("event_type")) + 5 * F.pmod("user_id", F.lit(b))))


def events_planted(spark: SparkSession, sf_dir: str, first: int, m: int, block: int, b: int = 1) -> DataFrame:
    """The first m items return every ``block`` items, with a fault in the sixth in every fourth block."""
    base = events_widened(spark, sf_dir, first, b) if b > 1 else events_global(spark, sf_dir, first)
    motif = base.filter(F.col("pos") <= m).select((F.col("pos") - 1).alias("place"), F.col("item").alias("motif"))
    p = F.col("pos") - 1
    planted = base.withColumn("place", F.pmod(p, F.lit(block))).join(F.broadcast(motif), "place", "left")
    fault = (F.col("place") == 5) & (F.pmod(F.floor(p / block), F.lit(4)) == 1)
    return planted.select("seq_id", "pos", F.when(F.col("motif").isNotNull() & ~fault, F.col("motif")).otherwise(F.col("item")).alias("item"))


def events_sticky(spark: SparkSession, sf_dir: str, first: int, every: int = 6, b: int = 1) -> DataFrame:
    """The first events, where an item stays until an event of a user whose number is divisible by ``every``: runs of geometric length.

    Long runs give few long patterns with frequencies far apart, as melodies and logs have them; independent items give none. ``b`` widens
    the alphabet to 5 b items by ``event_id mod b``. The windows go over ``first`` rows, which bounds them.
    """
    events = load(spark, sf_dir, "events", "event_id", "ts", "event_type", "user_id")
    base = numbered(events, ["ts", "event_id"], first)
    item = initial(F.col("event_type")) if b == 1 else letter(type_number(F.col("event_type")) + 5 * F.pmod("event_id", F.lit(b)))
    starts = F.when((F.col("pos") == 1) | (F.pmod("user_id", F.lit(every)) == 0), 1).otherwise(0)
    runs = base.select("pos", item.alias("own"), F.sum(starts).over(Window.orderBy("pos")).alias("run"))
    held = F.first("own").over(Window.partitionBy("run").orderBy("pos"))
    return shaped(runs.withColumn("held", held), F.col("held"))


def events_by_user(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = load(spark, sf_dir, "events", "event_id", "ts", "event_type", "user_id")
    return shaped(partitioned(events, "user_id", ["ts", "event_id"]), initial(F.col("event_type")))


def orders_by_customer(spark: SparkSession, sf_dir: str, item: str = "o_orderpriority", region: str | None = None) -> DataFrame:
    orders = load(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderdate", item)
    if region is not None:
        customer = load(spark, sf_dir, "customer", "c_custkey", "c_nationkey")
        nation = load(spark, sf_dir, "nation", "n_nationkey", "n_regionkey")
        regions = load(spark, sf_dir, "region", "r_regionkey", "r_name").filter(F.col("r_name") == region)
        own = customer.join(F.broadcast(nation), customer["c_nationkey"] == nation["n_nationkey"]).join(F.broadcast(regions), F.col("n_regionkey") == F.col("r_regionkey"))
        orders = orders.join(own.select("c_custkey"), orders["o_custkey"] == own["c_custkey"], "left_semi")
    return shaped(partitioned(orders, "o_custkey", ["o_orderdate", "o_orderkey"]), F.substring(item, 1, 1))


FLOW = ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"]


def line_state(flag: Column, status: Column) -> Column:
    """Six combinations as the letters A to F."""
    pairs = [F.lit(x) for x in ("AF", "AO", "NF", "NO", "RF", "RO")]
    return letter(F.array_position(F.array(*pairs), F.concat(flag, status)).cast("int") - 1)


def lineitem_flow(spark: SparkSession, sf_dir: str, first: int | None = None, by_supplier: bool = False) -> DataFrame:
    lines = load(spark, sf_dir, "lineitem", *FLOW, "l_returnflag", "l_linestatus")
    placed = partitioned(lines, "l_suppkey", FLOW) if by_supplier else numbered(lines, FLOW, first)
    return shaped(placed, line_state(F.col("l_returnflag"), F.col("l_linestatus")))


def brand_flow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Brands (25) in the order of each supplier's shipments."""
    lines = load(spark, sf_dir, "lineitem", *FLOW)
    part = load(spark, sf_dir, "part", "p_partkey", "p_brand")
    joined = lines.join(part, lines["l_partkey"] == part["p_partkey"])
    return shaped(partitioned(joined, "l_suppkey", FLOW), F.col("p_brand"))


def supplier_nation_flow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The supplier's nation in the order of shipments, a sequence for each region."""
    lines = load(spark, sf_dir, "lineitem", *FLOW)
    supplier = load(spark, sf_dir, "supplier", "s_suppkey", "s_nationkey")
    nation = load(spark, sf_dir, "nation", "n_nationkey", "n_name", "n_regionkey")
    joined = lines.join(supplier, lines["l_suppkey"] == supplier["s_suppkey"]).join(F.broadcast(nation), F.col("s_nationkey") == F.col("n_nationkey"))
    return shaped(partitioned(joined, "n_regionkey", FLOW), F.col("n_name"))


def exploded(df: DataFrame, key: str, items: Column) -> DataFrame:
    rows = df.select(F.col(key).cast("string").alias("seq_id"), F.posexplode(items).alias("at", "item"))
    return rows.select("seq_id", (F.col("at") + 1).cast("long").alias("pos"), "item")


def document_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = F.transform(F.split("text", "\n"), lambda x: F.trim(x))  # not F.trim itself, whose second argument would be the index
    return exploded(load(spark, sf_dir, "documents", "doc_id", "text"), "doc_id", F.filter(lines, lambda x: x != ""))


def words(text: str) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit(r"\p{L}+"), F.lit(0))


def document_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exploded(load(spark, sf_dir, "documents", "doc_id", "text"), "doc_id", words("text"))


def document_chars(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exploded(load(spark, sf_dir, "documents", "doc_id", "text"), "doc_id", F.filter(F.split("text", ""), lambda c: c != ""))


def labelled_documents(spark: SparkSession, sf_dir: str, quality: int = 1, toxic: int = 0) -> DataFrame:
    labels = load(spark, sf_dir, "labels", "doc_id", "quality", "toxic").filter((F.col("quality") == quality) & (F.col("toxic") == toxic))
    docs = load(spark, sf_dir, "documents", "doc_id", "text").join(labels.select("doc_id"), "doc_id", "left_semi")
    return exploded(docs, "doc_id", words("text"))


def passage_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exploded(load(spark, sf_dir, "benchmark", "item_id", "text"), "item_id", words("text"))


def page_tags(spark: SparkSession, sf_dir: str) -> DataFrame:
    tags = F.transform(F.regexp_extract_all("html", F.lit(r"<([a-zA-Z][a-zA-Z0-9]*)"), F.lit(1)), F.lower)
    return exploded(load(spark, sf_dir, "pages", "page_id", "html"), "page_id", tags)


def turn_roles(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shaped(partitioned(load(spark, sf_dir, "conversations", "conv_id", "turn", "role"), "conv_id", ["turn", "role"]), F.substring("role", 1, 1))


def embedding_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shaped(numbered(load(spark, sf_dir, "embeddings", "vec_id", "label"), ["vec_id"]), F.col("label").cast("string"))


def value_symbols(spark: SparkSession, sf_dir: str, first: int | None, low: float, high: float, bins: int) -> DataFrame:
    """A numeric column as items: equal-width bins of an event's value."""
    events = load(spark, sf_dir, "events", "event_id", "ts", "value")
    return shaped(numbered(events, ["ts", "event_id"], first), letter(F.width_bucket("value", F.lit(low), F.lit(high), F.lit(bins)).cast("int")))


def union_all(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)
