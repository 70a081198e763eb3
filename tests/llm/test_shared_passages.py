"""Texts that have one passage in common and little else are no candidates, in however many texts it is."""

import random

import numpy as np
from motifloom.llm import simhash_dedup as S

NAMES = ["f0", "f1", "f2"]


def test_a_passage_deals_few_pairs(spark):
    rng, rows = random.Random(9), []
    common, rare = [f"c{i}" for i in range(12)], [f"v{i}" for i in range(2000)]
    passage = " ".join(f"p{i}" for i in range(20))
    for d in range(400):  # long texts of the same frequent words come within three bits of one another
        body = [rng.choice(common) if rng.random() < 0.7 else rng.choice(rare) for _ in range(300)]
        rows.append((d, " ".join(body) + " " + passage))
    copies = [(1000 + d, text + " more") for d, text in rows[:20]]
    docs = spark.createDataFrame(rows + copies, "doc_id long, text string").repartition(4)
    printed = docs.mapInArrow(S.sketched(3, 5), "doc_id long, content long, f0 long, f1 long, f2 long, n_words long, lanes array<long>")
    heads = printed.select("content", *NAMES, "lanes").cache()
    links = S.candidate_links(heads, 3, 40).collect()  # whatever the distance of the fingerprints
    linked = {frozenset(x) for x in links}
    content = {r.doc_id: r.content for r in printed.collect()}
    assert {frozenset((content[d], content[1000 + d])) for d in range(20)} <= linked
    assert len(linked) < 60
    got = {r.doc_id: r.component_id for r in S.similar_documents(docs).collect()}
    assert got == {d: d % 1000 for d, _ in rows + copies}


def test_lanes_of_unlike_texts_differ(spark):
    """Least values are small, so their upper halves alone meet by chance."""
    rng = random.Random(3)
    docs = spark.createDataFrame([(d, " ".join(f"w{rng.randrange(10**9)}" for _ in range(3000))) for d in range(400)], "doc_id long, text string")
    printed = docs.mapInArrow(S.sketched(1, 5), "doc_id long, content long, f0 long, n_words long, lanes array<long>").collect()
    lanes = [x for r in printed for x in r.lanes]
    assert len(set(lanes)) == len(lanes) == 400 * S.LANES


def test_lanes_agree_independently():
    """Of texts 0.8 similar, the number of shared min-hashes varies as that of independent draws, and none shares no lane."""
    rng, shared = np.random.default_rng(1), []
    for _ in range(1500):
        one = rng.integers(0, 1 << 64, 500, dtype=np.uint64)
        other = np.concatenate([one[55:], rng.integers(0, 1 << 64, 55, dtype=np.uint64)])
        shared.append([(one * f).min() == (other * f).min() for f in S.LANE_FACTORS])
    shared = np.array(shared)
    s = shared.mean()
    assert 0.78 < s < 0.82 and shared.sum(axis=1).var() < 1.2 * shared.shape[1] * s * (1 - s)
    assert (shared[:, ::2] & shared[:, 1::2]).any(axis=1).all()
