"""Fuzzy line deduplication with DataFrame functions only.

A line's words (lower case, letters and digits) give it an identity hash and a 64-bit SimHash, in which every bit is the
majority over the words' hashes; the 64 counters of a line are summed in 8 packed sums (from 128 words on in 16, from ``CHUNK`` words on in
64 plain ones). Distinct lines are dealt to buckets by pigeonhole blocks: of b bit blocks, fingerprints that differ in at most
``RADIUS`` bits agree in b - RADIUS. Pairs of a bucket within RADIUS bits are verified by word edit distance: at most
1 - ``SIMILARITY`` of the longer line. Of every connected group, the occurrence that is first by (doc_id, line number) stays.

No link is lost, and not all pairs of a hot bucket are made. A first pass compares a line with the ``NEIGHBOURS`` lines before it and with the
bucket's first, and makes pairs of it with the first ``LINKS`` of those in reach; that is all pairs of buckets of up to NEIGHBOURS + 1 lines in which
no line has more. In all other buckets a second pass compares every line outside the bucket's largest group (as linked so far) with all lines of
other groups. Pairs inside a group cannot change the groups. A pair that shares several buckets counts in that of its first mask only.

Lines of one to ``MIN_WORDS`` - 1 words take part by equality only, and only if ``least_words`` admits them. A line without words never goes.

Defined results: null text has no lines; rows that repeat a doc_id count as the same document, so what stays in one stays in
all of them; a null doc_id is first in order; an empty table gives no rows; other columns are kept by ``clean`` and ignored
otherwise. Equal identity hashes of different lines are told by a second hash, and are an error.
"""

from __future__ import annotations

from functools import reduce
from itertools import combinations
from math import log2

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from motifloom.llm.common import documents, settled, stored
from motifloom.llm.graph import components

RADIUS, SIMILARITY, NEIGHBOURS, LINKS, MIN_WORDS, CHUNK_BITS = 3, 0.8, 127, 3, 5, 14
CHUNK = 1 << CHUNK_BITS
SPARE_BITS, BROADCAST_ROWS = 3, 500_000
#: Codes of words in the edit distance: the Unicode planes' characters below the surrogates.
FIRST_CODE, CODES, EXACT = 0x100, 0xD800 - 0x100, 1000


def words_of(line: Column) -> Column:
    low = F.lower(line)
    plain = F.octet_length(line) == F.char_length(line)  # the class of ASCII lines is cheaper to match
    return F.array_remove(F.when(plain, F.split(low, "[^a-z0-9]+")).otherwise(F.split(low, r"[^\p{L}\p{N}]+")), "")


def small(df: DataFrame):
    """A hint for a join with ``df``: broadcast it if it is below a size that was counted."""
    return F.broadcast if df.count() <= BROADCAST_ROWS else lambda x: x


def lines_of(docs: DataFrame, least_words: int = MIN_WORDS) -> DataFrame:
    """(doc_id, line_no, words, line, row) of the lines that take part; line is the identity hash, row a number of its own."""
    raw = docs.select("doc_id", F.posexplode(F.split("text", "\n")).alias("line_no", "raw"))
    # Numbered where the words are made: a filter is not pushed below numbers, where it would cut every line twice.
    lines = raw.select("doc_id", "line_no", words_of(F.col("raw")).alias("words"), F.monotonically_increasing_id().alias("row"))
    return lines.filter(F.size("words") >= least_words).select("doc_id", "line_no", "words", F.xxhash64("words").alias("line"), "row")


def word_hash(word: Column) -> Column:
    return F.xxhash64(F.lit(3), word)


def long_of(value: int) -> Column:
    return F.lit(value - (1 << 64) if value >> 63 else value).cast("long")


def majority(hashes: Column, width: int) -> Column:
    """Each bit that is set in over half the hashes, for fewer than 2 ** (width - 1) of them: their 64 counters are summed in ``width`` longs of
    64 / width fields. To a field is added what takes a majority to its last bit but one, so that no field and no long overflows."""
    fields = long_of(sum(1 << at for at in range(0, 64, width)))
    lift = (F.lit((1 << width - 2) - 1).cast("long") - F.floor(F.size(hashes) / 2)) * fields
    count = lambda k: F.aggregate(hashes, F.lit(0).cast("long"), lambda sums, h: sums + F.shiftrightunsigned(h, k).bitwiseAND(fields))
    bits = [F.shiftleft(F.shiftrightunsigned(count(k) + lift, width - 2).bitwiseAND(fields), k) for k in range(width)]
    return reduce(lambda x, y: x.bitwiseOR(y), bits)


def plain_majority(hashes: Column) -> Column:
    """The same for any number of hashes, with a counter a bit."""
    count = lambda k: F.aggregate(hashes, F.lit(0).cast("long"), lambda n, h: n + F.shiftrightunsigned(h, k).bitwiseAND(F.lit(1).cast("long")))
    return reduce(lambda x, y: x.bitwiseOR(y), [F.when(2 * count(k) > F.size(hashes), long_of(1 << k)).otherwise(F.lit(0).cast("long")) for k in range(64)])


def fingerprints(docs: DataFrame, least_words: int = MIN_WORDS) -> DataFrame:
    """(doc_id, line_no, line, twin, row, size, sim) of the lines that take part; twin is a second identity hash, sim is null for lines of under
    MIN_WORDS words, which are only compared for equality. A line's fingerprint is made where the line is read: no shuffle."""
    lines = lines_of(docs, least_words).withColumns({"twin": F.xxhash64(F.lit(17), "words"), "size": F.size("words"), "h": F.transform("words", lambda w: word_hash(w))})
    size, h = F.col("size"), F.col("h")
    sim = F.when(size < MIN_WORDS, F.lit(None).cast("long")).when(size < 128, majority(h, 8)).when(size < CHUNK, majority(h, 16)).otherwise(plain_majority(h))
    return lines.select("doc_id", "line_no", "line", "twin", "row", "size", sim.alias("sim"))


def masks(n: int, radius: int = RADIUS) -> list[int]:
    """Signed key masks: every choice of b - radius of b blocks, b by the number of lines."""
    b = radius + 1
    while b < 16 and 64 * (b - radius) // b < log2(max(n, 2)) + SPARE_BITS:
        b += 1
    edges = [64 * i // b for i in range(b + 1)]
    blocks = [(1 << hi) - (1 << lo) for lo, hi in zip(edges, edges[1:])]
    return [m - (1 << 64) if (m := sum(c)) >> 63 else m for c in combinations(blocks, b - radius)]


def bucket_of(k: Column, key_masks: list[int]) -> Column:
    """The bucket of a row under its k-th mask."""
    return F.xxhash64(k, F.col("sim").bitwiseAND(F.array(*[F.lit(m).cast("long") for m in key_masks])[k]))


def dealt(distinct: DataFrame, key_masks: list[int]) -> DataFrame:
    """(bucket, k, line, sim, size): every line in each of its buckets."""
    return under_masks(distinct, key_masks).select(bucket_of(F.col("k"), key_masks).alias("bucket"), "k", "line", "sim", "size")


def under_masks(distinct: DataFrame, key_masks: list[int]) -> DataFrame:
    """(k, line, sim, size): every line once for each mask."""
    return distinct.filter("sim is not null").select(F.explode(F.array(*map(F.lit, range(len(key_masks))))).alias("k"), "line", "sim", "size")


def same_size(x: Column, y: Column) -> Column:
    """Whether lines of so many words can be similar: their distance is the difference at least."""
    return F.least(x, y) + 1e-9 >= SIMILARITY * F.greatest(x, y)


def first_shared(x: Column, k: Column, key_masks: list[int]) -> Column:
    """Whether the k-th is the first mask under which rows that differ in the bits ``x`` lie together, if they do: a pair counts in one bucket."""
    return F.forall(F.slice(F.array(*[F.lit(m).cast("long") for m in key_masks]), F.lit(1), k), lambda m: x.bitwiseAND(m) != 0)


def candidates(distinct: DataFrame, key_masks: list[int]) -> DataFrame:
    """(a, b, bucket): pairs of lines within RADIUS bits that the first pass links; and, with a null pair, the buckets of which it leaves pairs to the second."""
    bucket = bucket_of(F.col("k"), key_masks)
    # Dealt by the bucket, which is not sent: it follows from what is.
    rows = under_masks(distinct, key_masks).repartition(bucket).select(bucket.alias("bucket"), "k", "line", F.struct("line", "sim", "size").alias("me"))
    order = Window.partitionBy("bucket").orderBy("line")
    before = F.collect_list("me").over(order.rowsBetween(-NEIGHBOURS, -1))
    compared = rows.select("bucket", "k", "me", F.first("me").over(order).alias("head"), F.row_number().over(order).alias("place"), before.alias("before")).filter("place > 1")
    others = F.when(F.col("place") > NEIGHBOURS + 1, F.concat("before", F.array("head"))).otherwise(F.col("before"))
    apart = lambda o: o["sim"].bitwiseXOR(F.col("me.sim"))
    close = F.filter(others, lambda o: (F.bit_count(apart(o)) <= RADIUS) & same_size(o["size"], F.col("me.size")) & first_shared(apart(o), F.col("k"), key_masks))
    compared = compared.select("bucket", "place", F.col("me.line").alias("line"), close.alias("close"))
    none = F.lit(None).cast("long")
    pairs = F.transform(F.slice("close", 1, LINKS), lambda o: F.struct(o["line"].alias("a"), F.col("line").alias("b"), none.alias("bucket")))
    left = F.when((F.col("place") == NEIGHBOURS + 2) | (F.size("close") > LINKS), F.array(F.struct(none.alias("a"), none.alias("b"), F.col("bucket").alias("bucket"))))
    return compared.select(F.explode(F.concat(pairs, F.coalesce(left, F.array().cast("array<struct<a:bigint,b:bigint,bucket:bigint>>")))).alias("o")).select("o.*").distinct()


def untested(distinct: DataFrame, key_masks: list[int], large: DataFrame, rooted: DataFrame) -> DataFrame:
    """(a, b): pairs within RADIUS bits, of different groups, in the ``large`` buckets, those left to the second pass: lines outside a bucket's largest group against all others."""
    rows = dealt(distinct, key_masks).join(small(large)(large), "bucket", "left_semi")
    groups = rooted.select(F.col("node").alias("line"), "root")
    rows = stored(rows.join(small(groups)(groups), "line", "left").select("bucket", "k", "line", "sim", "size", F.coalesce("root", "line").alias("root")))
    counted = rows.groupBy("bucket", "root").agg(F.count(F.lit(1)).alias("n")).groupBy("bucket")
    main = stored(counted.agg(F.max_by("root", F.struct("n", "root")).alias("main"), F.count(F.lit(1)).alias("roots")).filter("roots > 1").drop("roots"))
    asking = stored(rows.join(small(main)(main), "bucket").filter("root <> main").select("bucket", F.col("line").alias("a"), F.col("sim").alias("x"), F.col("size").alias("n"), F.col("root").alias("own"), "main"))
    both = asking.join(rows, "bucket").filter((F.col("own") != F.col("root")) & ((F.col("root") == F.col("main")) | (F.col("a") < F.col("line"))))
    apart = F.col("x").bitwiseXOR(F.col("sim"))
    both = both.filter((F.bit_count(apart) <= RADIUS) & same_size(F.col("n"), F.col("size")) & first_shared(apart, F.col("k"), key_masks))
    return both.select(F.least("a", "line").alias("a"), F.greatest("a", "line").alias("b")).distinct()


def coded(words: Column, number) -> Column:
    """One character a word, so that a string edit distance counts words; ``number`` gives a word's from 0."""
    return F.decode(F.unhex(F.concat_ws("", F.transform(words, lambda w: F.lpad(F.hex(number(w) + FIRST_CODE), 4, "0")))), "UTF-16BE")


def number_of(word: Column, salt: int = 0) -> Column:
    return F.pmod(F.xxhash64(F.lit(salt), word), F.lit(CODES))


def folded(words: Column, salt: int = 0) -> Column:
    """The words' codes by a hash: different words may share one, in one of ``CODES`` cases."""
    return coded(words, lambda w: number_of(w, salt))


def alike(x: Column, y: Column, code_x: Column, code_y: Column) -> Column:
    """Whether two lines' word edit distance is small enough. Folded codes can only lower it, so they discard; what passes is right if the folding
    is different for all words of the two, else it is decided on the words' numbers. Lines with over ``EXACT`` words between them, of which
    hundreds must differ to matter, are decided on a second, independent folding: to number words takes the square of their number."""
    limit = F.floor((1 - SIMILARITY) * F.greatest(F.length(code_x), F.length(code_y)) + 1e-9).cast("int")
    close = lambda a, b: F.call_function("levenshtein", a, b, limit) >= 0

    def settled(known):
        own = lambda words: coded(words, lambda w: F.array_position(known, w) - 1)
        apart = F.size(F.array_distinct(F.transform(known, lambda w: number_of(w)))) == F.size(known)  # not number_of itself, whose salt would be the index
        return F.when(apart, True).when(F.size(known) <= EXACT, close(own(x), own(y))).otherwise(close(folded(x, 1), folded(y, 1)))

    # A lambda's variable is computed once, where an expression would be again for every word.
    return close(code_x, code_y) & F.transform(F.array(F.array_distinct(F.concat(x, y))), settled)[0]


def verified(docs: DataFrame, distinct: DataFrame, pairs: DataFrame) -> DataFrame:
    """(a, b): the ``pairs`` whose lines are similar."""
    wanted = pairs.select(F.explode(F.array("a", "b")).alias("line")).distinct()
    place = stored(distinct.join(wanted, "line", "left_semi").select("line", F.col("holder").alias("id"), F.col("line_no").alias("no")))
    hint = small(place)
    # Only the documents of one occurrence of each are cut into lines, and only those lines into words.
    holders = docs.join(hint(place.select("id").distinct()), docs["doc_id"].eqNullSafe(F.col("id")), "left_semi")
    raw = holders.select("doc_id", F.posexplode(F.split("text", "\n")).alias("line_no", "raw"))
    raw = raw.join(hint(place), raw["doc_id"].eqNullSafe(F.col("id")) & (F.col("line_no") == F.col("no")))
    texts = raw.select("line", words_of(F.col("raw")).alias("words")).filter(F.xxhash64("words") == F.col("line"))
    texts = stored(texts.withColumn("code", folded(F.col("words"))).dropDuplicates(["line"]))
    both = pairs.join(texts.withColumnsRenamed({"line": "a", "words": "x", "code": "code_x"}), "a").join(texts.withColumnsRenamed({"line": "b", "words": "y", "code": "code_y"}), "b")
    return both.filter(alike(F.col("x"), F.col("y"), F.col("code_x"), F.col("code_y"))).select("a", "b")


def groups(docs: DataFrame, lines: DataFrame) -> DataFrame:
    """(node, root): the groups of similar lines of more than one distinct line."""
    same = F.when(F.min("twin") == F.max("twin"), F.min("row")).otherwise(F.raise_error(F.lit("two different lines share an identity hash")).cast("long"))
    distinct = stored(lines.groupBy("line").agg(F.min("sim").alias("sim"), F.min("size").alias("size"), F.min_by("doc_id", "row").alias("holder"), F.min_by("line_no", "row").alias("line_no"), same.alias("row")))
    key_masks = masks(distinct.count())
    found = stored(candidates(distinct, key_masks))
    pairs, large = found.filter("a is not null").select("a", "b"), found.filter("bucket is not null").select("bucket")
    links = settled(lambda: verified(docs, distinct, pairs))
    rooted = components(links)
    if large.isEmpty():
        return rooted
    more = settled(lambda: untested(distinct, key_masks, large, rooted))
    return rooted if more.isEmpty() else components(links.unionAll(settled(lambda: verified(docs, distinct, more))))


def repeated_lines(docs: DataFrame, least_words: int = MIN_WORDS) -> DataFrame:
    """(doc_id, line_no, line) of all occurrences that go."""
    lines = stored(fingerprints(docs, least_words))
    rooted = settled(lambda: groups(docs, lines))
    grouped = lines.join(small(rooted)(rooted), lines["line"] == rooted["node"], "left").select("doc_id", "line_no", "line", F.coalesce("root", "line").alias("root"))
    # Materialised, so that both sides of the join are plain exchanges and a hot group's rows can be split.
    first = stored(grouped.groupBy("root").agg(F.min(F.struct("doc_id", "line_no")).alias("first"), F.count(F.lit(1)).alias("n")).filter("n > 1"))
    again = grouped.join(small(first)(first), "root")
    return again.filter(~F.struct("doc_id", "line_no").eqNullSafe(F.col("first"))).select("doc_id", "line_no", "line")


def removed_of(docs: DataFrame, least_words: int = MIN_WORDS) -> DataFrame:
    """(doc_id, removed): per document with lines to remove, their numbers and identities."""
    return settled(lambda: repeated_lines(docs, least_words).groupBy("doc_id").agg(F.array_sort(F.collect_set(F.struct("line_no", "line"))).alias("removed")))


def deduplicate(docs: DataFrame, least_words: int = MIN_WORDS) -> DataFrame:
    """doc_id, n_lines, n_removed and the numbers of the removed lines, from 0, of every document."""
    docs = docs.select("doc_id", "text")
    counted = docs.select("doc_id", F.coalesce(F.size(F.split("text", "\n")), F.lit(0)).alias("n_lines"))
    counted = counted.withColumn("n_lines", F.greatest(F.col("n_lines"), F.lit(0)))
    gone = removed_of(docs, least_words).withColumnRenamed("doc_id", "id")
    numbers = F.coalesce(F.filter(F.col("removed.line_no"), lambda k: k < F.col("n_lines")), F.array().cast("array<int>"))
    return counted.join(gone, counted["doc_id"].eqNullSafe(gone["id"]), "left").select("doc_id", "n_lines", F.size(numbers).alias("n_removed"), numbers.alias("removed_lines"))


def clean(docs: DataFrame, least_words: int = MIN_WORDS) -> DataFrame:
    """``docs`` with the repeated lines taken out of ``text``; all columns and rows stay."""
    gone = removed_of(docs.select("doc_id", "text"), least_words).withColumnsRenamed({"doc_id": "gone_id", "removed": "gone_lines"})
    lines = F.split("text", "\n")
    numbered = F.transform(lines, lambda x, i: F.struct(i.alias("line_no"), F.xxhash64(words_of(x)).alias("line"), x.alias("raw")))
    left = F.filter(numbered, lambda x: ~F.array_contains(F.col("gone_lines"), F.struct(x["line_no"], x["line"])))
    text = F.when(F.col("gone_lines").isNull(), F.col("text")).otherwise(F.array_join(F.transform(left, lambda x: x["raw"]), "\n"))
    return docs.join(gone, docs["doc_id"].eqNullSafe(gone["gone_id"]), "left").withColumn("text", text).select(*docs.columns)


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return deduplicate(documents(spark, sf_dir), least_words=1)
