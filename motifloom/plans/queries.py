"""Named queries over the given tables, each with its SQL where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from motifloom.functions import bits as B
from motifloom.functions import patterns as P
from motifloom.operators import baselines, bitindex, mining, ranking
from motifloom.operators import errors as E
from motifloom.operators.errors import ErrorModel
from motifloom.plans import oracle as O
from motifloom.plans import workloads as W
from motifloom.sources import sequences as S
from motifloom.sources.tables import load

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}

GIVEN = ["C", "CE", "EV", "PSV", "CEP", "VVSE", "PPCE"]
L = 1000
INS, DEL, EXACT = ErrorModel.insertion(1), ErrorModel.deletion(1), ErrorModel.exact()
MIN_FREQ, MAX_LEN = 10, 4


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLES[f.__name__] = sql
        return f

    return add


def marks(spark, sf_dir, first):
    index = bitindex.build(S.events_global(spark, sf_dir, first), -(-first // 64) * 64)
    return bitindex.one_segment(index, first)


# Bit layer.


@query("SELECT upper(substr(event_type, 1, 1)) AS item, CAST((pos - 1) // 1024 AS BIGINT) AS seg, CAST(count(*) AS BIGINT) AS n FROM (SELECT event_type, row_number() OVER (ORDER BY ts, event_id) AS pos FROM events) GROUP BY 1, 2")
def q_bit_index(spark, sf_dir):
    return bitindex.build(S.events_global(spark, sf_dir), 1024).select("item", F.col("seg").cast("long").alias("seg"), B.popcount(F.col("words")).alias("n"))


@query("SELECT upper(substr(event_type, 1, 1)) AS item, CAST(count(*) AS BIGINT) AS freq FROM events GROUP BY 1")
def q_item_frequency(spark, sf_dir):
    return bitindex.item_frequency(bitindex.build(S.events_global(spark, sf_dir)))


@query(f"WITH {O.events(200)} SELECT CAST(pos - 66 AS BIGINT) AS position FROM ev WHERE item = 'C' AND pos > 66")
def q_lshift_positions(spark, sf_dir):
    return marks(spark, sf_dir, 200).select(F.explode(B.positions(B.lshift(F.col("marks")["C"], 66, 200))).alias("position"))


@query(f"WITH {O.events(200)} SELECT CAST(pos AS BIGINT) AS position FROM ev WHERE item <> 'C'")
def q_complement_positions(spark, sf_dir):
    return marks(spark, sf_dir, 200).select(F.explode(B.positions(B.bnot(F.col("marks")["C"], 200))).alias("position"))


def given_hits(kind: str, tolerance: int, first: int | None, patterns=None) -> str:
    patterns = patterns or GIVEN
    return f"WITH {O.events(first)}, {O.strings()}, {O.given(patterns)}, {O.hits(kind, tolerance, max(map(len, patterns)))}"


@query(given_hits("insertion", 2, 300) + " SELECT pattern, e AS errors, CAST(i AS BIGINT) AS start FROM hit")
def q_insertion_planes(spark, sf_dir):
    own = marks(spark, sf_dir, 300)
    each = [F.struct(F.lit(p).alias("pattern"), F.lit(e).alias("errors"), B.positions(plane).alias("starts")) for p in GIVEN for e, plane in enumerate(E.insertion_planes(bitindex.marks_of(p, 300), 2, 300))]
    return own.select(F.explode(F.array(*each)).alias("r")).select("r.pattern", "r.errors", F.explode("r.starts").alias("start"))


def column_frequency(spark, sf_dir, model, planes):
    own = marks(spark, sf_dir, 300)
    each = [F.struct(F.lit(p).alias("pattern"), B.popcount(E.mask(bitindex.marks_of(p, 300), model, 300, planes)).alias("ft_freq")) for p in GIVEN]
    return own.select(F.explode(F.array(*each)).alias("r")).select("r.pattern", F.length("r.pattern").alias("pattern_len"), "r.ft_freq")


def frequency_sql(kind, tolerance, first=300):
    return given_hits(kind, tolerance, first) + f", {O.FREQ} SELECT p.pattern, CAST(length(p.pattern) AS INTEGER) AS pattern_len, coalesce(ft_freq, 0) AS ft_freq FROM pat p LEFT JOIN f ON p.pattern = f.pattern"


@query(frequency_sql("insertion", 2))
def q_insertion_frequency(spark, sf_dir):
    return column_frequency(spark, sf_dir, ErrorModel.insertion(2), "incremental")


@query(frequency_sql("insertion", 2))
def q_insertion_frequency_direct(spark, sf_dir):
    return column_frequency(spark, sf_dir, ErrorModel.insertion(2), "direct")


@query(frequency_sql("deletion", 2))
def q_deletion_frequency(spark, sf_dir):
    return column_frequency(spark, sf_dir, ErrorModel.deletion(2), "direct")


@query(frequency_sql("deletion", 2))
def q_deletion_frequency_union(spark, sf_dir):
    return column_frequency(spark, sf_dir, ErrorModel.deletion(2), "incremental")


@query(frequency_sql("insertion", 2, None))
def q_frequency_segments(spark, sf_dir):
    return mining.frequencies(S.events_global(spark, sf_dir), [tuple(p) for p in GIVEN], ErrorModel.insertion(2), 512)


@query(frequency_sql("deletion", 1, None))
def q_frequency_segments_deletion(spark, sf_dir):
    return mining.frequencies(S.events_global(spark, sf_dir), [tuple(p) for p in GIVEN], DEL, 512)


@query(f"""WITH {O.events(300)}, {O.given(["CE", "PSV", "CEP", "VVSE"])}, read AS (
  SELECT pattern, i, list_reduce(list_prepend(0, list_transform(string_split(substr(pattern, 2), ''), lambda c: ascii(c))), lambda k, c: CASE WHEN substr(s, i + CAST(k AS INTEGER), 1) = chr(CAST(c AS INTEGER)) THEN k + 1 ELSE k END) AS k
  FROM pat, (SELECT s, unnest(generate_series(1, length(s))) AS i FROM (SELECT string_agg(item, '' ORDER BY pos) AS s FROM ev)))
SELECT pattern, CAST(i AS BIGINT) AS start, CAST(length(pattern) - 1 - k AS INTEGER) AS errors FROM read WHERE length(pattern) - 1 - k <= 1""")
def q_deletion_planes(spark, sf_dir):
    """Lowest plane of each start of the tails (all items but the first): planes overlap from the tail's length on."""
    own, each = marks(spark, sf_dir, 300), []
    for p in ("CE", "PSV", "CEP", "VVSE"):
        planes = E.deletion_planes(bitindex.marks_of(p[1:], 300), 1, 300)
        each += [F.struct(F.lit(p).alias("pattern"), F.lit(e).alias("errors"), B.positions(x).alias("starts")) for e, x in enumerate(planes)]
    rows = own.select(F.explode(F.array(*each)).alias("r")).select("r.pattern", "r.errors", F.explode("r.starts").alias("start"))
    return rows.groupBy("pattern", "start").agg(F.min("errors").alias("errors"))


def windows(spark, sf_dir, size):
    seq = S.events_global(spark, sf_dir, 500)
    ahead = Window.orderBy("pos").rowsBetween(0, size - 1)
    own = seq.select(F.col("pos").alias("start"), F.collect_list("item").over(ahead).alias("w"))
    return own.crossJoin(F.broadcast(spark.createDataFrame([(p, list(p)) for p in GIVEN], "pattern string, items array<string>")))


@query(given_hits("insertion", 2, 500) + " SELECT pattern, CAST(i AS BIGINT) AS start, min(e) AS errors FROM hit GROUP BY 1, 2")
def q_min_errors_insertion(spark, sf_dir):
    e = P.least_insertions(F.col("items"), F.col("w"))
    return windows(spark, sf_dir, 6).select("pattern", "start", e.alias("errors")).filter((F.col("errors") <= 2) & ((F.length("pattern") > 1) | (F.col("errors") == 0)))


@query(given_hits("deletion", 2, 500) + " SELECT pattern, CAST(i AS BIGINT) AS start, min(e) AS errors FROM hit GROUP BY 1, 2")
def q_min_errors_deletion(spark, sf_dir):
    e = P.least_deletions(F.col("items"), F.col("w"))
    return windows(spark, sf_dir, 4).select("pattern", "start", e.alias("errors")).filter("errors <= 2")


ROLES = "WITH r AS (SELECT conv_id, string_agg(substr(role, 1, 1), '' ORDER BY turn, role) AS s FROM conversations GROUP BY conv_id)"


def role_lists(spark, sf_dir):
    return mining.packed(S.turn_roles(spark, sf_dir)).select(F.col("seq_id").cast("long").alias("conv_id"), "items")


@query(ROLES + " SELECT conv_id FROM r WHERE s LIKE '%u%u%a%'")
def q_subsequence(spark, sf_dir):
    return role_lists(spark, sf_dir).filter(P.is_subsequence(F.array(*map(F.lit, "uua")), F.col("items"))).select("conv_id")


@query(ROLES + " SELECT conv_id FROM r WHERE contains(s, 'uau')")
def q_subpattern(spark, sf_dir):
    return role_lists(spark, sf_dir).filter(P.is_subpattern(F.array(*map(F.lit, "uau")), F.col("items"))).select("conv_id")


@query(given_hits("insertion", 1, None) + ", m AS (SELECT pattern, i, min(e) AS errors FROM hit GROUP BY 1, 2) SELECT m.pattern, CAST(m.i AS BIGINT) AS start, m.errors, substr(s.s, m.i, length(m.pattern) + m.errors) AS matched FROM m, s")
def q_explain_hits(spark, sf_dir):
    return mining.hits(S.events_global(spark, sf_dir), [tuple(p) for p in GIVEN], INS, 4096).drop("seq_id")


# Miners.


def sql_repeating(model, **source):
    return O.repeating(source.get("source", O.events(L)), model.kind, model.tolerance, MAX_LEN, MIN_FREQ)


def all_patterns(spark, sf_dir, model, seq=None):
    return mining.repeating(S.events_global(spark, sf_dir, L) if seq is None else seq, model, MIN_FREQ, max_len=MAX_LEN)


def mined(spark, sf_dir, model, strategy, seq=None, **options):
    seq = S.events_global(spark, sf_dir, L) if seq is None else seq
    return mining.mine(seq, model, min_len=2, k=8, min_freq=MIN_FREQ, max_len=MAX_LEN, strategy=strategy, **options).patterns.drop("seq_id")


def register_miners():
    for name, model in (("insertion", INS), ("deletion", DEL), ("exact", EXACT)):
        base, top = sql_repeating(model), f", {O.NON_TRIVIAL} {O.top(8, 2)}"
        fields = "SELECT pattern, pattern_len, ft_freq FROM "

        def ftrp(spark, sf_dir, model=model):
            return all_patterns(spark, sf_dir, model)

        def nontrivial(spark, sf_dir, model=model):
            return ranking.non_trivial(all_patterns(spark, sf_dir, model))

        def top_table(spark, sf_dir, model=model):
            return ranking.top_k(ranking.non_trivial(all_patterns(spark, sf_dir, model)), 8, 2)

        def exhaustive(spark, sf_dir, model=model):
            return mined(spark, sf_dir, model, "exhaustive")

        def banded(spark, sf_dir, model=model):
            return mined(spark, sf_dir, model, "banded")

        def segmented(spark, sf_dir, model=model):
            return mined(spark, sf_dir, model, "exhaustive", segment=256)

        for key, f, sql in (
            (f"q_ftrp_{name}", ftrp, base + fields + "r"), (f"q_nontrivial_{name}", nontrivial, f"{base}, {O.NON_TRIVIAL} {fields}nt"), (f"q_topk_{name}", top_table, base + top),
            (f"q_topk_exhaustive_{name}", exhaustive, base + top), (f"q_topk_banded_{name}", banded, base + top), (f"q_topk_segments_{name}", segmented, base + top),
        ):
            QUERIES[key], ORACLES[key] = f, sql


register_miners()


@query(sql_repeating(INS) + f", {O.NON_TRIVIAL}, t AS (SELECT *, rank() OVER (ORDER BY ft_freq DESC) AS r FROM nt WHERE pattern_len >= 2) SELECT CAST(row_number() OVER (ORDER BY ft_freq DESC, pattern_len DESC, pattern) AS INTEGER) AS rank, pattern, pattern_len, ft_freq FROM t WHERE r <= 8")
def q_topk_with_ties(spark, sf_dir):
    return ranking.top_k(ranking.non_trivial(all_patterns(spark, sf_dir, INS)), 8, 2, with_ties=True)


PLANTED = O.planted(L, 10, 50)


@query(sql_repeating(INS, source=PLANTED) + f", {O.NON_TRIVIAL} {O.top(8, 2)}")
def q_topk_banded_planted(spark, sf_dir):
    return mined(spark, sf_dir, INS, "banded", S.events_planted(spark, sf_dir, L, 10, 50))


@query(sql_repeating(INS, source=PLANTED).replace("r AS (SELECT * FROM f", "r AS (SELECT * FROM f") + f" SELECT CAST((SELECT count(DISTINCT item) FROM ev) * (1 + count(*)) AS BIGINT) AS candidates, CAST(count(*) AS BIGINT) AS patterns FROM r WHERE pattern_len < {MAX_LEN}")
def q_candidate_count(spark, sf_dir):
    rounds = mining.mine_exhaustive(S.events_planted(spark, sf_dir, L, 10, 50), INS, min_len=2, k=8, min_freq=MIN_FREQ, max_len=MAX_LEN).rounds
    return rounds.agg(F.sum("candidates").alias("candidates"), F.sum(F.when(F.col("round") < MAX_LEN, F.col("survivors")).otherwise(0)).alias("patterns"))


@query(sql_repeating(INS, source=PLANTED) + f", {O.NON_TRIVIAL} SELECT CAST(count(*) AS BIGINT) AS max_k FROM nt WHERE pattern_len >= 3")
def q_max_k(spark, sf_dir):
    found = ranking.non_trivial(all_patterns(spark, sf_dir, INS, S.events_planted(spark, sf_dir, L, 10, 50)))
    return found.filter("pattern_len >= 3").agg(F.count(F.lit(1)).alias("max_k"))


@query()
def q_raising_stats(spark, sf_dir):
    return mining.mine_raising(S.events_planted(spark, sf_dir, 2000, 14, 100), ErrorModel.insertion(1), min_len=8, k=5, min_freq=10).rounds


@query()
def q_ablation_stats(spark, sf_dir):
    seq, out = S.events_planted(spark, sf_dir, 2000, 14, 100), []
    for name, options in (("both", {}), ("priority only", {"raise_threshold": False}), ("raising only", {"prioritise": False})):
        rounds = mining.mine_raising(seq, ErrorModel.insertion(1), min_len=8, k=5, min_freq=10, **options).rounds
        out.append(rounds.agg(F.lit(name).alias("variant"), F.sum("candidates").alias("candidates"), F.max("threshold").alias("threshold")))
    return S.union_all(out)


for _name in ("vary_length", "vary_alphabet", "vary_tolerance", "vary_deletions", "vary_min_len", "vary_k", "motif_agreement"):
    QUERIES[f"q_{_name}"] = getattr(W, _name)

for _name in W.EXPERIMENTS:
    QUERIES[f"q_{_name}"] = lambda spark, sf_dir, name=_name: W.full_search(spark, sf_dir, name)
    ORACLES[f"q_{_name}"] = W.full_search_sql(_name)
    QUERIES[f"q_{_name}_pruning"] = lambda spark, sf_dir, name=_name: W.pruning(spark, sf_dir, name)

USERS = f"ev AS (SELECT CAST(user_id AS VARCHAR) AS seq_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS pos, {O.EVENT_ITEM} AS item FROM events)"


@query(f"WITH {USERS}, {O.strings()}, {O.alphabet(3)}, {O.hits('insertion', 1, 3)}, r AS (SELECT seq_id, pattern, CAST(length(pattern) AS INTEGER) AS pattern_len, CAST(count(DISTINCT i) AS BIGINT) AS ft_freq FROM hit GROUP BY 1, 2 HAVING count(DISTINCT i) >= 3), "
       "nt AS (SELECT * FROM r WHERE NOT EXISTS (SELECT 1 FROM r q WHERE q.seq_id = r.seq_id AND q.ft_freq = r.ft_freq AND q.pattern_len > r.pattern_len AND contains(q.pattern, r.pattern))) "
       "SELECT seq_id, CAST(row_number() OVER (PARTITION BY seq_id ORDER BY ft_freq DESC, pattern_len DESC, pattern) AS INTEGER) AS rank, pattern, pattern_len, ft_freq FROM nt WHERE pattern_len >= 2 QUALIFY rank <= 3")
def q_topk_per_user(spark, sf_dir):
    return mining.mine(S.events_by_user(spark, sf_dir), INS, min_len=2, k=3, min_freq=3, max_len=3, strategy="exhaustive", scope="per_sequence").patterns


@query(O.repeating(USERS, "insertion", 1, 3, 200) + f", {O.NON_TRIVIAL} {O.top(8, 2)}")
def q_topk_pooled(spark, sf_dir):
    return mining.mine(S.events_by_user(spark, sf_dir), INS, min_len=2, k=8, min_freq=200, max_len=3, strategy="banded").patterns.drop("seq_id")


@query(f"WITH {O.events(500)}, {O.strings()}, {O.alphabet(4)}, {O.hits('insertion', 0, 4)}, {O.FREQ} SELECT pattern, pattern_len, ft_freq AS freq FROM f WHERE ft_freq > 1")
def q_repeats_by_position_pairs(spark, sf_dir):
    return baselines.repeats_by_position_pairs(S.events_global(spark, sf_dir, 500), 4)


ORACLES["q_repeats_by_joining"] = ORACLES["q_repeats_by_position_pairs"]


@query(ORACLES["q_repeats_by_joining"])
def q_repeats_by_joining(spark, sf_dir):
    return baselines.repeats_by_joining(S.events_global(spark, sf_dir, 500), 4)


# Builders: counts of adjacent pairs, and of short patterns with one insertion.


def pairs(seq: DataFrame) -> DataFrame:
    after = F.lead("item").over(Window.partitionBy("seq_id").orderBy("pos"))
    return seq.select("item", after.alias("following")).filter("following is not null").groupBy("item", "following").agg(F.count(F.lit(1)).alias("n"))


def pairs_sql(source: str) -> str:
    return f"WITH q AS ({source}) SELECT item, following, CAST(count(*) AS BIGINT) AS n FROM (SELECT item, lead(item) OVER (PARTITION BY seq_id ORDER BY pos) AS following FROM q) WHERE following IS NOT NULL GROUP BY 1, 2"


#: Places of the items that follow a start, one of two insertions at most: lengths two and three.
EMBEDDINGS = [(1,), (2,), (1, 2), (1, 3), (2, 3)]


def tolerant(seq: DataFrame) -> DataFrame:
    """Patterns of two and three items with one insertion allowed: the first item, those that follow (a line each), and the number of starts.

    A start counts once for each distinct pattern among its embeddings. Patterns are counted by their 128-bit digests, and each one's text is
    read at one of its places, so that items are sent once, not once for each pattern they are in.
    """
    lists = mining.packed(seq.withColumn("seq_id", F.coalesce("seq_id", F.lit(""))))
    near = lists.select("seq_id", F.posexplode(F.arrays_zip(*[F.slice("items", k + 1, F.greatest(F.size("items") - k, F.lit(0))).alias(f"a{k}") for k in range(4)])).alias("at", "near"))
    again = {(2,): "near.a1 = near.a2", (1, 3): "near.a2 = near.a3", (2, 3): "near.a1 = near.a2"}  # embeddings that repeat an earlier one

    def hit(code: int, places: tuple[int, ...]):
        key = F.md5(F.concat_ws("\n", "near.a0", *[f"near.a{k}" for k in places]))
        there = F.col(f"near.a{places[-1]}").isNotNull() & ~F.expr(again.get(places, "false"))
        return F.when(there, F.struct(F.unhex(key).alias("key"), (F.col("at").cast("long") * 8 + code).alias("place")))

    hits = near.select("seq_id", F.inline(F.array_compact(F.array(*[hit(c, p) for c, p in enumerate(EMBEDDINGS)]))))
    counted = hits.groupBy("key").agg(F.first(F.struct("seq_id", "place")).alias("one"), F.count(F.lit(1)).alias("n"))
    found = counted.groupBy("one.seq_id").agg(F.collect_list(F.struct("one.place", "n")).alias("found"))

    def text(r):
        at, code = F.shiftright(r["place"], 3).cast("int"), r["place"].bitwiseAND(F.lit(7))
        rest = F.lit(None).cast("string")
        for c, places in enumerate(EMBEDDINGS):
            rest = F.when(code == c, F.concat_ws("\n", *[F.get("items", at + k) for k in places])).otherwise(rest)
        return F.struct(F.get("items", at).alias("item"), rest.alias("following"), r["n"].alias("n"))

    return lists.join(found, "seq_id").select(F.inline(F.transform("found", text)))


def tolerant_sql(source: str) -> str:
    near = "{0}.seq_id IS NOT DISTINCT FROM x.seq_id AND {0}.pos = x.pos + {1}"
    return f"""WITH q AS ({source}), gaps(d, e) AS (VALUES (1, NULL), (2, NULL), (1, 2), (1, 3), (2, 3)), hit AS (
  SELECT DISTINCT x.seq_id, x.pos, x.item, CASE WHEN e IS NULL THEN y.item ELSE y.item || chr(10) || z.item END AS following
  FROM q x CROSS JOIN gaps JOIN q y ON {near.format("y", "d")} LEFT JOIN q z ON {near.format("z", "e")} WHERE e IS NULL OR z.item IS NOT NULL)
SELECT item, following, CAST(count(*) AS BIGINT) AS n FROM hit GROUP BY 1, 2"""


FLOW = "l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice"
LINES = "(SELECT doc_id, unnest(string_split(text, chr(10))) AS x, generate_subscripts(string_split(text, chr(10)), 1) AS pos FROM documents)"
BUILDERS = {
    "q_orders_patterns": (lambda s, d: S.orders_by_customer(s, d), "SELECT o_custkey AS seq_id, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS pos, substr(o_orderpriority, 1, 1) AS item FROM orders"),
    "q_orders_of_region": (
        lambda s, d: S.orders_by_customer(s, d, "o_orderstatus", "ASIA"),
        "SELECT o_custkey AS seq_id, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS pos, o_orderstatus AS item FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE r_name = 'ASIA'",
    ),
    "q_lineitem_patterns": (
        lambda s, d: S.lineitem_flow(s, d, by_supplier=True),
        f"SELECT l_suppkey AS seq_id, row_number() OVER (PARTITION BY l_suppkey ORDER BY {FLOW}) AS pos, substr('ABCDEF', list_position(['AF','AO','NF','NO','RF','RO'], l_returnflag || l_linestatus), 1) AS item FROM lineitem",
    ),
    "q_brand_flow": (lambda s, d: S.brand_flow(s, d), f"SELECT l_suppkey AS seq_id, row_number() OVER (PARTITION BY l_suppkey ORDER BY {FLOW}) AS pos, p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey"),
    "q_supplier_nation_flow": (
        lambda s, d: S.supplier_nation_flow(s, d),
        f"SELECT n_regionkey AS seq_id, row_number() OVER (PARTITION BY n_regionkey ORDER BY {FLOW}) AS pos, n_name AS item FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey",
    ),
    "q_turn_roles": (lambda s, d: S.turn_roles(s, d), "SELECT conv_id AS seq_id, row_number() OVER (PARTITION BY conv_id ORDER BY turn, role) AS pos, substr(role, 1, 1) AS item FROM conversations"),
    "q_page_tags": (
        lambda s, d: S.page_tags(s, d),
        "SELECT page_id AS seq_id, generate_subscripts(t, 1) AS pos, lower(unnest(t)) AS item FROM (SELECT page_id, regexp_extract_all(html, '<([a-zA-Z][a-zA-Z0-9]*)', 1) AS t FROM pages)",
    ),
    "q_embedding_labels": (lambda s, d: S.embedding_labels(s, d), "SELECT 0 AS seq_id, row_number() OVER (ORDER BY vec_id) AS pos, CAST(label AS VARCHAR) AS item FROM embeddings"),
    "q_document_lines": (lambda s, d: S.document_lines(s, d), f"SELECT doc_id AS seq_id, row_number() OVER (PARTITION BY doc_id ORDER BY pos) AS pos, trim(x, ' ') AS item FROM {LINES} WHERE trim(x, ' ') <> ''"),
}


#: Builders whose query counts fault-tolerant frequencies of two and three items.
TOLERANT = {"q_document_lines"}


def register_builders():
    for name, (build, source) in BUILDERS.items():
        count, sql = (tolerant, tolerant_sql) if name in TOLERANT else (pairs, pairs_sql)
        QUERIES[name] = lambda spark, sf_dir, build=build, count=count: count(build(spark, sf_dir))
        ORACLES[name] = sql(source)


register_builders()


# Operations around the miners.


@query("""WITH q AS (SELECT upper(substr(event_type, 1, 1)) AS item, count(*) AS n FROM events GROUP BY 1), t AS (SELECT sum(n) AS all_n FROM q)
SELECT CAST(all_n AS BIGINT) AS seq_len, CAST((SELECT count(*) FROM q) AS BIGINT) AS alphabet, round((SELECT -sum(n / all_n * log2(n / all_n)) FROM q), 6) AS entropy FROM t""")
def q_sequence_profile(spark, sf_dir):
    counts = S.events_global(spark, sf_dir).groupBy("item").agg(F.count(F.lit(1)).alias("n"))
    share = F.col("n") / F.col("all_n")
    total = counts.agg(F.sum("n").alias("all_n"))
    return counts.crossJoin(F.broadcast(total)).agg(F.max("all_n").alias("seq_len"), F.count(F.lit(1)).alias("alphabet"), F.round(-F.sum(share * F.log2(share)), 6).alias("entropy"))


def tolerance_sql(op: str) -> str:
    a, b = (O.repeating(O.events(L), "insertion", d, 3, MIN_FREQ) for d in (1, 0))
    return f"SELECT pattern FROM ({a} SELECT pattern FROM r) {op} SELECT pattern FROM ({b} SELECT pattern FROM r)"


def with_and_without(spark, sf_dir):
    seq = S.events_global(spark, sf_dir, L)
    return [mining.repeating(seq, m, MIN_FREQ, max_len=3).select("pattern") for m in (INS, EXACT)]


@query(tolerance_sql("EXCEPT"))
def q_added_by_tolerance(spark, sf_dir):
    tolerant, exact = with_and_without(spark, sf_dir)
    return tolerant.exceptAll(exact)


@query(tolerance_sql("INTERSECT"))
def q_common_patterns(spark, sf_dir):
    tolerant, exact = with_and_without(spark, sf_dir)
    return tolerant.intersect(exact)


@query("""SELECT r_name, n_name, CAST(count(*) AS BIGINT) AS n FROM (SELECT o_custkey, substr(o_orderpriority, 1, 1) AS a, lead(substr(o_orderpriority, 1, 1)) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS b FROM orders)
JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE a = '1' AND b = '2' GROUP BY ROLLUP (r_name, n_name)""")
def q_pattern_rollup(spark, sf_dir):
    after = F.lead("item").over(Window.partitionBy("seq_id").orderBy("pos"))
    hits = S.orders_by_customer(spark, sf_dir).select(F.col("seq_id").cast("long").alias("o_custkey"), "item", after.alias("b")).filter("item = '1' and b = '2'")
    customer, nation, region = load(spark, sf_dir, "customer", "c_custkey", "c_nationkey"), load(spark, sf_dir, "nation", "n_nationkey", "n_name", "n_regionkey"), load(spark, sf_dir, "region", "r_regionkey", "r_name")
    joined = hits.join(customer, F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(region), F.col("n_regionkey") == F.col("r_regionkey"))
    return joined.rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT event_id, CAST(count(*) FILTER (WHERE event_type = 'error') OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 9 PRECEDING AND CURRENT ROW) AS BIGINT) AS errors FROM events")
def q_sliding_counts(spark, sf_dir):
    last = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-9, 0)
    return load(spark, sf_dir, "events", "event_id", "user_id", "ts", "event_type").select("event_id", F.count(F.when(F.col("event_type") == "error", 1)).over(last).alias("errors"))


@query("""SELECT p.event_id, coalesce(max(e.event_id), -1) AS last_error FROM events p LEFT JOIN (SELECT user_id, event_id, ts FROM events WHERE event_type = 'error') e ON e.user_id = p.user_id
AND (e.ts, e.event_id) = (SELECT (x.ts, x.event_id) FROM events x WHERE x.user_id = p.user_id AND x.event_type = 'error' AND x.ts <= p.ts ORDER BY x.ts DESC, x.event_id DESC LIMIT 1) WHERE p.event_type = 'purchase' GROUP BY 1""")
def q_asof(spark, sf_dir):
    """The user's latest error at or before each purchase: one pass of a running last value, no range join."""
    events = load(spark, sf_dir, "events", "event_id", "user_id", "ts", "event_type")
    upto = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, 0)
    error = F.when(F.col("event_type") == "error", F.struct("ts", "event_id"))
    return events.withColumn("last", F.max(error).over(upto)).filter("event_type = 'purchase'").select("event_id", F.coalesce("last.event_id", F.lit(-1).cast("long")).alias("last_error"))
