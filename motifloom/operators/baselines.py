"""Exact repeats by two older routes: pairs of equal positions, and joining occurrences. Both need tolerance 0."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from motifloom.functions import bits as B
from motifloom.operators import bitindex
from motifloom.operators.positions import durable, global_positions


def repeats_by_position_pairs(seq: DataFrame, max_len: int) -> DataFrame:
    """pattern, pattern_len, freq of parts that occur twice or more, from the matrix of equal position pairs.

    Runs of equal pairs along a diagonal are maximal common parts of two places; the work is quadratic in the length.
    """
    a = seq.select("seq_id", F.col("pos").alias("p"), "item")
    b = seq.select("seq_id", F.col("pos").alias("q"), F.col("item").alias("item"))
    pairs = a.join(b, ["seq_id", "item"]).filter("p < q").select("seq_id", "p", (F.col("q") - F.col("p")).alias("gap"))
    island = F.col("p") - F.row_number().over(Window.partitionBy("seq_id", "gap").orderBy("p"))
    runs = pairs.withColumn("island", island).groupBy("seq_id", "gap", "island").agg(F.min("p").alias("begin"), F.count(F.lit(1)).alias("n"))
    parts = runs.select("seq_id", "gap", "begin", "n", F.explode(F.sequence(F.lit(1), F.least(F.col("n"), F.lit(max_len)).cast("int"))).alias("pattern_len"))
    parts = parts.select("seq_id", "gap", "pattern_len", F.explode(F.sequence(F.col("begin"), F.col("begin") + F.col("n") - F.col("pattern_len"))).alias("start"))
    places = parts.select("seq_id", "pattern_len", F.explode(F.array(F.col("start"), F.col("start") + F.col("gap"))).alias("start")).distinct()
    return counted(places.join(text_from(seq, max_len), ["seq_id", "start"]))


def text_from(seq: DataFrame, size: int) -> DataFrame:
    """(seq_id, start, text): up to ``size`` items from each position on."""
    ahead = Window.partitionBy("seq_id").orderBy("pos").rowsBetween(0, size - 1)
    return seq.select("seq_id", F.col("pos").alias("start"), F.array_join(F.collect_list("item").over(ahead), "").alias("text"))


def counted(places: DataFrame) -> DataFrame:
    named = places.withColumn("pattern", F.substring("text", F.lit(1), F.col("pattern_len")))
    return named.groupBy("pattern", "pattern_len").agg(F.count(F.lit(1)).alias("freq"))


def repeats_by_joining(seq: DataFrame, max_len: int) -> DataFrame:
    """The same patterns by joining occurrences: lengths double, and lengths between come from overlapping halves."""
    known = {1: repeated(seq.select("seq_id", F.col("pos").alias("start"), F.col("item").alias("pattern")))}
    size = 1
    while size < max_len:
        for n in range(size + 1, min(2 * size, max_len) + 1):
            left = known[size]
            right = left.select("seq_id", (F.col("start") - (n - size)).alias("start"), F.col("pattern").alias("rest"))
            both = left.join(right, ["seq_id", "start"])
            known[n] = repeated(both.select("seq_id", "start", F.concat("pattern", F.substring("rest", 2 * size - n + 1, n)).alias("pattern")))
        size = min(2 * size, max_len)
    out = None
    for n, places in known.items():
        part = places.groupBy("pattern").agg(F.count(F.lit(1)).alias("freq")).select("pattern", F.lit(n).alias("pattern_len"), "freq")
        out = part if out is None else out.unionByName(part)
    return out


def repeated(places: DataFrame) -> DataFrame:
    """Occurrences of patterns that occur twice or more."""
    often = places.groupBy("pattern").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("pattern")
    return places.join(often, "pattern", "left_semi").select("seq_id", "start", "pattern")


def tolerant_itemsets(tx: DataFrame, size: int, missing: int, min_support: int) -> DataFrame:
    """(items, support): sets of ``size`` items of which at least size - missing are in each of ``min_support`` transactions (tx, item).

    Sets grow by a larger item a level. With a tolerance, support does not fall with growth below the level
    where it starts to bind, so sets are pruned only from missing + 1 items on. Item names hold no comma.
    """
    items = tx.select("item").distinct()
    held = tx.groupBy("tx").agg(F.collect_set("item").alias("held"))  # bounded by the number of items
    level = items.select(F.array("item").alias("set"))
    for n in range(2, size + 1):
        level = level.join(F.broadcast(items), F.element_at("set", -1) < F.col("item")).select(F.concat("set", F.array("item")).alias("set"))
        if n > missing + 1:
            hits = held.join(F.broadcast(level), F.size(F.array_intersect("held", "set")) >= n - missing)
            level = hits.groupBy("set").agg(F.count(F.lit(1)).alias("support")).filter(F.col("support") >= min_support)
            level = level if n == size else level.select("set")
    return level.select(F.array_join("set", ",").alias("items"), "support")


def vector_itemsets(tx: DataFrame, size: int, missing: int, min_support: int, segment: int = 8_192) -> DataFrame:
    """(items, support): what ``tolerant_itemsets`` finds, from one bit sequence of transactions per item instead of the transactions.

    Transactions are numbered and cut into segments. A set's members are joined with their bit sequences by item, and those of a segment
    (no more than ``size``) are folded into planes: plane m marks the transactions that hold m members or more. Sets grow by equal
    beginnings, and both parts must have the support, which never rises with growth. Item names hold no comma.
    """
    if not 0 <= missing < size:
        raise ValueError("a set must hold more items than may be missing")
    numbers = global_positions(tx.select("tx").distinct(), ["tx"])
    index = durable(bitindex.build(tx.join(numbers, "tx").select(F.lit("all").alias("seq_id"), "pos", "item").distinct(), segment).select("seg", "item", "words"))
    empty = F.array_repeat(F.lit(0).cast("long"), segment // B.WORD)
    level = index.select(F.array("item").alias("set")).distinct()
    for n in range(1, size + 1):
        need = max(n - missing, 0)
        if n > 1:
            start, last = F.slice("set", 1, n - 2), F.element_at("set", -1)
            left, right = level.select(start.alias("start"), "set"), level.select(start.alias("start"), last.alias("item"))
            level = left.join(right, "start").filter(F.element_at("set", -1) < F.col("item")).select(F.concat("set", F.array("item")).alias("set"))
        if need:
            members = level.select("set", F.explode("set").alias("item")).join(index, "item")
            folded = members.groupBy("set", "seg").agg(F.collect_list("words").alias("vectors"))
            held = folded.select("set", B.popcount(F.aggregate("vectors", F.array(*[empty] * need), one_more(need))[need - 1]).alias("n"))
            counted = durable(held.groupBy("set").agg(F.sum("n").alias("support")).filter(F.col("support") >= min_support))
            level = counted if n == size else counted.select("set")
    return level.select(F.array_join("set", ",").alias("items"), "support")


def one_more(need: int):
    """Planes after one more member: those with m - 1 members that have it now hold m."""
    return lambda planes, words: F.array(*[B.bor(planes[m], B.band(planes[m - 1], words) if m else words) for m in range(need)])


def closed_itemsets(tx: DataFrame, k: int, min_len: int, max_len: int, min_support: int) -> DataFrame:
    """(items, support): the k best-supported closed itemsets of at least ``min_len`` items; the threshold rises to the k-th support.

    Level-wise over (tx, item); a set is closed if no set one item larger has its support, so one level more than wanted is counted.
    """
    items = tx.select("item").distinct()
    held = tx.groupBy("tx").agg(F.collect_set("item").alias("held"))
    level, all_sets, threshold = items.select(F.array("item").alias("set")), None, min_support
    for n in range(1, max_len + 2):
        counted = held.join(F.broadcast(level), F.size(F.array_intersect("held", "set")) == n).groupBy("set").agg(F.count(F.lit(1)).alias("support"))
        counted = durable(counted.filter(F.col("support") >= threshold))
        all_sets = counted if all_sets is None else all_sets.unionByName(counted)
        if n > min_len:  # sets of the length below are now known to be closed or not
            best = closed(all_sets).filter((F.size("set") >= min_len) & (F.size("set") < n)).orderBy(F.desc("support")).limit(k).agg(F.count(F.lit(1)).alias("n"), F.min("support").alias("s")).first()
            threshold = max(threshold, best.s) if best.n == k else threshold
        level = counted.join(F.broadcast(items), F.element_at("set", -1) < F.col("item")).select(F.concat("set", F.array("item")).alias("set"))
    done = closed(all_sets).filter(F.size("set").between(min_len, max_len))
    named = done.select(F.array_join("set", ",").alias("items"), "support")
    return named.orderBy(F.desc("support"), "items").limit(k)


def closed(sets: DataFrame) -> DataFrame:
    smaller = sets.select("support", F.explode(F.transform("set", lambda x: F.array_except(F.col("set"), F.array(x)))).alias("set")).distinct()
    return sets.join(smaller, ["support", "set"], "left_anti")


def closed_sequences(seq: DataFrame, k: int, min_len: int, max_len: int) -> DataFrame:
    """(pattern, support): the k best-supported closed subsequences (gaps allowed) of at least ``min_len`` items, by prefix projection.

    Support counts sequences. A projected row is the first place behind which a sequence can go on; a pattern is closed if no pattern
    one item longer that holds it has its support. One-character items.
    """
    first = seq.groupBy("seq_id", "item").agg(F.min("pos").alias("at")).select("seq_id", F.col("item").alias("pattern"), "at")
    rows, out = first, None
    for n in range(1, max_len + 2):
        counted = durable(rows.groupBy("pattern").agg(F.count(F.lit(1)).alias("support")).filter("support > 1"))
        out = counted if out is None else out.unionByName(counted)
        kept = rows.join(counted.select("pattern"), "pattern", "left_semi")
        grown = kept.join(seq.select("seq_id", "pos", "item"), "seq_id").filter("pos > at")
        rows = durable(grown.groupBy("seq_id", F.concat("pattern", "item").alias("pattern")).agg(F.min("pos").alias("at")))
    n = F.length("pattern")
    parts = out.filter(n > 1).select("support", F.explode(F.transform(F.sequence(F.lit(1), n), lambda i: F.concat(F.substring("pattern", F.lit(1), i - 1), F.substring("pattern", i + 1, n)))).alias("pattern")).distinct()
    done = out.join(parts, ["support", "pattern"], "left_anti").filter(F.length("pattern").between(min_len, max_len))
    return done.orderBy(F.desc("support"), F.desc(F.length("pattern")), "pattern").limit(k).select("pattern", "support")
