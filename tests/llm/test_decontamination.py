"""Alignment against a plain matrix; leaks planted in copies, edits and halves."""

import random

import numpy as np
from motifloom.llm import decontamination as D


def plain_align(text, item):
    h = [[0] * (len(text) + 1) for _ in range(len(item) + 1)]
    for j in range(1, len(item) + 1):
        for i in range(1, len(text) + 1):
            h[j][i] = max(0, h[j - 1][i - 1] + (2 if item[j - 1] == text[i - 1] else -1), h[j - 1][i] - 1, h[j][i - 1] - 1)
    return max(map(max, h))


def test_alignment_scores():
    rng = random.Random(4)
    for _ in range(200):
        text, item = ([rng.randrange(4) for _ in range(rng.randrange(1, 25))] for _ in range(2))
        assert D.align(np.array(text), np.array(item))[0] == plain_align(text, item)


def test_planted_leaks(spark):
    rng = random.Random(6)
    vocabulary = [f"word{i}" for i in range(3000)] + ["the", "of", "and"] * 400
    make = lambda n: [rng.choice(vocabulary) for _ in range(n)]
    items = [make(rng.randrange(15, 60)) for _ in range(30)]
    rows, want = [], set()
    for d in range(300):
        body, i = make(rng.randrange(0, 300)), d % 30
        copy = list(items[i])
        kind = d // 30
        if kind == 1:
            copy[7::8] = ["changed"] * len(copy[7::8])
        elif kind == 2:
            copy = copy[: len(copy) * 2 // 3 + 1]
        elif kind == 3:
            del copy[5::9]
        elif kind == 4:
            copy = copy[: len(copy) // 4]
        if kind < 5:
            body[len(body) // 2 : len(body) // 2] = copy
        if kind < 4:
            want.add((d, i))
        rows.append((d, ("  ".join(body)).upper() if kind == 0 else ", ".join(body), "x"))
    rows += [(1000, None, "x"), (1001, "", "x"), (0, rows[0][1], "again")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, score string")
    bench = spark.createDataFrame([(i, " ".join(x), "q") for i, x in enumerate(items)] + [(90, None, "q"), (91, "two words", "q"), (92, "", "q")], "item_id long, text string, doc_id string")
    got = D.leaks(docs, bench).collect()
    assert {(r.doc_id, r.item_id) for r in got} == want and len(got) == len(want) + 1
    assert all(0.5 <= r.score <= 1 for r in got) and all(r.score == 1 and r.doc_end - r.doc_start == len(items[r.item_id]) for r in got if r.doc_id < 30)
    blocks = {(r.doc_id, r.item_id, r.score) for r in D.leaks(docs, bench, block_bytes=2000).collect()}
    assert blocks == {(r.doc_id, r.item_id, r.score) for r in got}
    assert {r.doc_id for r in D.decontaminate(docs, bench).collect()} == {r[0] for r in rows} - {d for d, _ in want}


def test_leak_held_by_most_documents(spark):
    rng = random.Random(1)
    item = " ".join(f"w{rng.randrange(10**6)}" for _ in range(30))
    rows = [(d, f"a{d} b{d} c{d} {item} z{d}") for d in range(60)] + [(100 + d, f"q{d} r{d} s{d}") for d in range(30)]
    docs, bench = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame([(5, item)], "item_id long, text string")
    assert {r.doc_id for r in D.leaks(docs, bench).collect()} == set(range(60))
    none = spark.createDataFrame([], "doc_id long, text string")
    assert D.leaks(none, bench).count() == 0 and D.leaks(docs, bench.limit(0)).count() == 0
