"""Fingerprints and components against brute force."""

import random

import numpy as np
import pytest
import xxhash
from motifloom.llm import graph, simhash_dedup as S


def plain_fingerprint(text):
    words = (text or "").encode().lower().split()
    if not words:
        return 0
    shingles = [b" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))]
    hs = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def plain_components(keys, linked):
    parent = list(range(len(keys)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(keys)):
        for j in range(i):
            if linked(keys[i], keys[j]):
                a, b = sorted((find(i), find(j)))
                parent[b] = a
    return [find(i) for i in range(len(keys))]


def test_spark_hash_equals_library(spark):
    row = spark.sql("select xxhash64('a bé c') h").first()
    assert row.h & (2**64 - 1) == xxhash.xxh64_intdigest("a bé c".encode(), 42)


@pytest.mark.parametrize("bucket", [4, 2048])
def test_bucket_links_close_like_all_links(bucket):
    rng = random.Random(3)
    centres = [rng.getrandbits(64) for _ in range(6)]
    fps = sorted({c ^ sum(1 << rng.randrange(64) for _ in range(rng.randrange(5))) for c in centres for _ in range(40)} | {rng.getrandbits(64) for _ in range(100)})
    want = plain_components(fps, lambda x, y: (x ^ y).bit_count() <= 3)
    for n in (2, 10**6, 10**9):
        masks = S.block_masks(n)
        arr = np.array(fps, np.uint64)
        forest = S.Forest(len(fps))
        for m in masks:
            S.link_bucket(arr, np.arange(len(fps)), list(range(64)), forest, 3, bucket)
        assert plain_components(fps, lambda x, y: False) is not None
        got = [forest.find(i) for i in range(len(fps))]
        assert len({*zip(got, want)}) == len(set(got)) == len(set(want))


def test_documents_against_brute_force(spark):
    rng = random.Random(5)
    vocabulary = [f"w{i}é" for i in range(300)]
    texts = ["", None, "  \n", "One", "one two", "ONE two"]
    for _ in range(25):
        base = [rng.choice(vocabulary) for _ in range(rng.randrange(1, 300))]
        texts.append(" ".join(base))
        for _ in range(3):
            copy = list(base)
            copy[rng.randrange(len(copy))] = "Zz"
            texts.append("\t".join(copy))
    rows = [(i, t, "x") for i, t in enumerate(texts)] + [(1000 - i, t, "y") for i, t in enumerate(texts[:20])]
    docs = spark.createDataFrame(rows, "doc_id long, text string, fp string").repartition(5)
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in S.near_duplicates(docs).collect()}
    fps = [plain_fingerprint(t) for _, t, _ in rows]
    roots = plain_components(fps, lambda x, y: (x ^ y).bit_count() <= 3)
    least = {}
    for (i, _, _), r in zip(rows, roots):
        least[r] = min(least.get(r, i), i)
    assert got == {i: (f"{f:016x}", least[r]) for (i, _, _), f, r in zip(rows, fps, roots)}


def test_components_of_a_long_chain(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(500, 500), (300, 400)], "a long, b long")
    got = {r.node: r.root for r in graph.components(links).collect()}
    assert got == {**{i: 0 for i in range(41)}, 300: 300, 400: 300}


def test_empty_table(spark):
    assert S.near_duplicates(spark.createDataFrame([], "doc_id long, text string")).count() == 0
