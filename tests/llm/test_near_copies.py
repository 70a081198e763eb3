"""Near copies of the pipeline against brute force on full shingle sets."""

import random

import pyarrow as pa
from motifloom.llm import decontamination, simhash_dedup as S


def shingles(text):
    ws = text.lower().split()
    return {tuple(ws[i : i + 5]) for i in range(len(ws) - 4)} or {tuple(ws)}


def plain_components(rows):
    """Smallest doc_id of each document's group: closure of pairs with any fingerprint within 3 bits and shingle similarity 0.8."""
    batch = pa.RecordBatch.from_arrays([pa.array([d for d, _ in rows]), pa.array([t for _, t in rows])], names=["doc_id", "text"])
    fps = [[], [], []]
    for b in S.bag_fingerprints(3)([batch]):
        for k in range(3):
            fps[k] += b.column(2 + k).to_pylist()
    sets, parent = [shingles(t) for _, t in rows], list(range(len(rows)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            if any(((f[i] ^ f[j]) & (2**64 - 1)).bit_count() <= 3 for f in fps):
                shared = len(sets[i] & sets[j])
                if shared >= 0.8 * (len(sets[i]) + len(sets[j]) - shared):
                    a, b = sorted((find(i), find(j)))
                    parent[b] = a
    return {d: rows[find(i)][0] for i, (d, _) in enumerate(rows)}


def edited(rng, words, n):
    out = list(words)
    for i in rng.sample(range(len(out)), n):
        out[i] = f"new{rng.randrange(10**9)}"
    return " ".join(out)


def test_long_pairs_at_the_threshold(spark):
    rng, rows = random.Random(21), []
    for g in range(60):
        base = [f"v{rng.randrange(5000)}" for _ in range(2000)]
        rows += [(2 * g, " ".join(base)), (2 * g + 1, edited(rng, base, rng.randrange(43, 50)))]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    got = {r.doc_id: r.component_id for r in S.similar_documents(docs).collect()}
    want = plain_components(rows)
    assert got == want and 10 < sum(d != c for d, c in want.items()) < 58


def test_groups_of_many_edited_copies(spark):
    rng, rows = random.Random(5), []
    for g in range(8):
        base = [f"v{rng.randrange(3000)}" for _ in range(300)]
        rows += [(100 * g, " ".join(base)), *((100 * g + k, edited(rng, base, rng.randrange(4, 7))) for k in range(1, 41))]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    got = {r.doc_id: r.component_id for r in S.similar_documents(docs).collect()}
    assert got == plain_components(rows)


def test_groups_larger_than_a_block(spark):
    """The passes over blocks find what one block finds: a star of copies, a chain of edits, and a family below the threshold."""
    rng, rows = random.Random(6), []
    for g, edits in enumerate((5, 9)):
        base = [f"v{rng.randrange(3000)}" for _ in range(300)]
        rows += [(1000 * g, " ".join(base)), *((1000 * g + k, edited(rng, base, rng.randrange(edits, edits + 3))) for k in range(1, 41))]
    chain = [f"v{rng.randrange(3000)}" for _ in range(300)]
    for k in range(40):
        rows.append((5000 + k, " ".join(chain)))
        chain[rng.randrange(300)] = f"step{k}"
        chain[rng.randrange(300)] = f"next{k}"
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    want = plain_components(rows)
    assert 40 < sum(d != c for d, c in want.items()) < 110
    for block in (6, 25):
        assert {r.doc_id: r.component_id for r in S.similar_documents(docs, block=block).collect()} == want


def test_case_and_punctuation_make_no_difference(spark):
    rng = random.Random(4)
    words = [f"v{rng.randrange(3000)}" for _ in range(60)]
    rows = [(1, " ".join(words)), (2, ". ".join(words).upper()), (3, " ".join(reversed(words))), (4, " ".join(words[:30]))]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert {r.doc_id: r.component_id for r in S.similar_documents(docs).collect()} == {1: 1, 2: 1, 3: 3, 4: 4}


def test_null_and_repeated_ids(spark):
    rng = random.Random(8)
    texts = [" ".join(f"v{rng.randrange(3000)}" for _ in range(80)) for _ in range(12)]
    rows = [(None, t) for t in texts[:5]] + [(7, t) for t in texts[5:9]] + [(1, texts[9]), (7, texts[9].upper()), (None, texts[0]), (2**63 - 1, texts[10]), (8, texts[11])]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    want = sorted([(str(d), t) for d, t in rows[:10]] + [(str(d), t) for d, t in rows[12:]])
    assert sorted((str(r.doc_id), r.text) for r in S.keep_one(docs).collect()) == want
    items = spark.createDataFrame([(1, " ".join(texts[2].split()[10:60])), (2, texts[6])], "item_id long, text string")
    left = [(str(d), t) for d, t in rows if t not in (texts[2], texts[6])]
    assert sorted((str(r.doc_id), r.text) for r in decontamination.decontaminate(docs, items).collect()) == sorted(left)


def test_candidates_of_hot_min_hashes(spark):
    """Dividing a shared min-hash by bit blocks loses no candidate of the brute force."""
    rng, rows = random.Random(12), []
    passage = " ".join(f"p{k}" for k in range(60))
    for g in range(60):
        base = [f"v{rng.randrange(3000)}" for _ in range(80)]
        rows += [(10 * g, passage + " " + " ".join(base)), (10 * g + 1, passage + " " + edited(rng, base, 2)), (10 * g + 2, passage + " " + edited(rng, base, 40))]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    names = ["f0", "f1", "f2"]
    printed = docs.mapInArrow(S.sketched(3, 5), "doc_id long, content long, f0 long, f1 long, f2 long, n_words long, lanes array<long>")
    heads = printed.select("content", "doc_id", *names, "lanes").cache()
    of = {r.content: r.doc_id for r in heads.collect()}
    want = plain_components(rows)
    assert sum(d != c for d, c in want.items()) >= 40
    for most in (2048, 10):
        parent = {d: d for d, _ in rows}

        def find(x):
            while parent[x] != x:
                x = parent[x]
            return x

        links = S.candidate_links(heads, 3, S.RADIUS, most).collect()
        assert len(links) < 40 * len(rows)
        for r in links:
            parent[find(of[r.a])] = find(of[r.b])
        assert all(find(d) == find(c) for d, c in want.items())
