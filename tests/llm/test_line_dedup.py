"""Line groups against brute force over all pairs of lines."""

import random
import re

from motifloom.llm import line_dedup as L
from pyspark.sql import functions as F




def edit(x, y):
    row = list(range(len(y) + 1))
    for i, a in enumerate(x, 1):
        last, row[0] = row[0], i
        for j, b in enumerate(y, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (a != b))
    return row[-1]


def plain(spark, docs, rows):
    """Removed line numbers per document: all pairs within 3 bits and 0.8 word similarity are linked."""
    sims = {r.line: r.sim for r in L.fingerprints(docs).select("line", "sim").collect()}
    words = {r.line: r.words for r in L.lines_of(docs).collect()}
    keys = sorted(sims)
    parent = {k: k for k in keys}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, a in enumerate(keys):
        for b in keys[:i]:
            if ((sims[a] ^ sims[b]) & (2**64 - 1)).bit_count() <= 3 and edit(words[a], words[b]) <= 0.2 * max(len(words[a]), len(words[b])):
                parent[find(a)] = find(b)
    first, seen = {}, []
    for r in sorted(L.lines_of(docs).collect(), key=lambda r: (r.doc_id, r.line_no)):
        root = find(r.line)
        if first.setdefault(root, (r.doc_id, r.line_no)) != (r.doc_id, r.line_no):
            seen.append((r.doc_id, r.line_no))
    return sorted(set(seen))


def make_rows():
    rng = random.Random(9)
    vocabulary = [f"wo{i}" for i in range(500)]
    make = lambda n: [rng.choice(vocabulary) for _ in range(n)]
    base = [make(rng.randrange(5, 60)) for _ in range(20)]
    rows = []
    for d in range(80):
        lines = []
        for _ in range(rng.randrange(1, 6)):
            kind, ws = rng.randrange(4), list(rng.choice(base))
            if kind == 0:
                ws = make(rng.randrange(1, 40))
            elif kind == 1:
                ws[rng.randrange(len(ws))] = "edit"
            elif kind == 2:
                ws = [w.upper() + "!" for w in ws]
            lines.append(" ".join(ws))
        rows.append((d, "\n".join(lines), "k"))
    return rows + [(200, None, "k"), (201, "", "k"), (202, "\n\n", "k"), (203, "a b\na b\na b", "k"), (204, "Ää öö üü ßß éé\nää ÖÖ üü ßß éé.", "k")]


def test_against_all_pairs(spark):
    rows = make_rows()
    docs = spark.createDataFrame(rows, "doc_id long, text string, line string").repartition(5)
    got = {r.doc_id: r for r in L.deduplicate(docs).collect()}
    assert len(got) == len(rows)
    removed = sorted((d, k) for d, r in got.items() for k in r.removed_lines)
    assert removed == plain(spark, docs, rows) and len(removed) > 50 and (204, 1) in removed and got[203].n_removed == 0
    assert all(r.n_removed == len(r.removed_lines) for r in got.values()) and got[200].n_lines == 0 and got[202].n_lines == 3
    cleaned = {r.doc_id: r for r in L.clean(docs).collect()}
    for d, text, mark in rows:
        want = None if text is None else "\n".join(x for k, x in enumerate(text.split("\n")) if k not in got[d].removed_lines)
        assert cleaned[d].text == want and cleaned[d].line == mark


def test_fingerprint_is_a_majority(spark):
    docs = spark.createDataFrame([(1, "one two two three four, FIVE")], "doc_id long, text string")
    hashes = [r.h for r in spark.sql("select xxhash64(3, w) h from (select explode(array('one','two','two','three','four','five')) w)").collect()]
    want = sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > 6)
    assert L.fingerprints(docs).first().sim & (2**64 - 1) == want


def test_empty_table(spark):
    none = spark.createDataFrame([], "doc_id long, text string")
    assert L.deduplicate(none).count() == 0 and L.clean(none).count() == 0


def variants(rng, n, fixed, free):
    base = [f"w{rng.randrange(2000)}" for _ in range(fixed)]
    out = []
    for _ in range(n):
        ws = list(base)
        for i in rng.sample(range(fixed), free):
            ws[i] = f"x{rng.randrange(10**6)}"
        out.append(" ".join(ws))
    return out


def test_families_of_variants_against_all_pairs(spark):
    """Buckets of hundreds of lines: every link counts, also those between lines that are no neighbours."""
    rng, rows = random.Random(31), []
    for k, (n, fixed, free) in enumerate(((300, 60, 1), (120, 40, 3), (60, 12, 1), (80, 30, 9))):
        rows += [(1000 * k + i, line, "k") for i, line in enumerate(variants(rng, n, fixed, free))]
    docs = spark.createDataFrame(rows, "doc_id long, text string, line string").repartition(4)
    removed = sorted((r.doc_id, k) for r in L.deduplicate(docs).collect() for k in r.removed_lines)
    want = plain(spark, docs, rows)
    assert removed == want and len(want) > 150


def test_short_lines_by_equality(spark):
    docs = spark.createDataFrame([(1, "a b\nA, b\n--\n--\nc"), (2, "a b\nx y z\nb a"), (3, None)], "doc_id long, text string")
    got = {r.doc_id: r.removed_lines for r in L.deduplicate(docs, least_words=1).collect()}
    assert got == {1: [1], 2: [0], 3: []}
    assert [r.removed_lines for r in L.deduplicate(docs).orderBy("doc_id").collect()] == [[], [], []]


def test_long_lines_and_repeated_rows(spark):
    """Beyond the packed counters, and counters of many equal rows."""
    rng = random.Random(3)
    long = [f"w{rng.randrange(10**6)}" for _ in range(L.CHUNK + 500)]
    near = list(long)
    near[5] = near[700] = "other"
    rows = [(1, " ".join(long)), (2, " ".join(near)), (3, "qqq " * (L.CHUNK + 9)), (4, "qqq " * (L.CHUNK + 8))]
    rows += [(7, " ".join(["same"] * 40 + ["line"] * 21))] * 900
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    got = {}
    for r in L.deduplicate(docs).collect():
        got.setdefault(r.doc_id, set()).add(r.n_removed)
    assert got == {1: {0}, 2: {1}, 3: {0}, 4: {1}, 7: {0}}


def test_equal_folded_codes_are_no_equal_words(spark, monkeypatch):
    row = spark.createDataFrame([(["a", "b", "c", "d", "e"], ["a", "b", "x", "y", "e"])], "x array<string>, y array<string>")
    import pyspark.sql.functions as F

    monkeypatch.setattr(L, "number_of", lambda w, salt=0: F.lit(1))  # all words alike
    x, y = F.col("x"), F.col("y")
    assert row.select(L.alike(x, y, L.folded(x), L.folded(y)).alias("z")).first().z is False
    assert row.select(L.alike(x, x, L.folded(x), L.folded(x)).alias("z")).first().z is True


def test_pairs_grow_with_lines(spark):
    """A family of near copies gives each line a few pairs a bucket, none twice, and still one group."""
    family = variants(random.Random(5), 120, 60, 1)
    docs = spark.createDataFrame([(k, line) for k, line in enumerate(family)], "doc_id long, text string").repartition(4)
    distinct = L.fingerprints(docs).select("line", "sim", "size")
    key_masks = L.masks(distinct.count())
    found = [(r.a, r.b) for r in L.candidates(distinct, key_masks).filter("a is not null").collect()]
    sims = {r.line: r.sim for r in distinct.collect()}
    close = sum(((x ^ y) & (2**64 - 1)).bit_count() <= L.RADIUS for i, x in enumerate(sims.values()) for y in list(sims.values())[:i])
    assert len(set(found)) == len(found) <= L.LINKS * len(key_masks) * len(family) < close
    assert sum(r.n_removed for r in L.deduplicate(docs).collect()) == len(plain(spark, docs, [(k, x, "k") for k, x in enumerate(family)]))


def test_first_shared_mask(spark):
    key_masks = L.masks(1000)
    rows = spark.createDataFrame([(x, k) for x in (0, 1, 1 << 20, (1 << 62) + 5, (1 << 40) + (1 << 18) + 1) for k in range(len(key_masks))], "x long, k int")
    for r in rows.select("x", "k", L.first_shared(F.col("x"), F.col("k"), key_masks).alias("z")).collect():
        assert r.z == all(r.x & m for m in key_masks[: r.k])


def test_packed_majority_up_to_its_limit(spark):
    rng = random.Random(8)
    rows = [(n, [rng.getrandbits(64) - 2**63 if i % 3 else -1 for i in range(n)]) for n in (5, 63, 64, 126, 127)] + [(127, [-1] * 127), (126, [-1] * 63 + [0] * 63)]
    for r in spark.createDataFrame(rows, "n int, h array<bigint>").select("n", "h", L.majority(F.col("h"), 8).alias("sim")).collect():
        assert r.sim & (2**64 - 1) == sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in r.h) > r.n)
