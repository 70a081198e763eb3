"""Span removal against a dictionary of all windows; words against plain splitting."""

import hashlib
import random
import re

import pyarrow as pa
import pytest
from motifloom.llm import substring_dedup as S
from motifloom.llm import words as W


def plain(rows, span):
    split = [(d, re.findall("[^\x20\x09-\x0d]+", t or "")) for d, t, *_ in rows]
    first = {}
    for d, ws in split:
        for i in range(len(ws) - span + 1):
            k = tuple(ws[i : i + span])
            first[k] = min(first.get(k, d), d)
    out = []
    for d, ws in split:
        gone = set()
        for i in range(len(ws) - span + 1):
            if first[tuple(ws[i : i + span])] < d:
                gone.update(range(i, i + span))
        kept = " ".join(x for i, x in enumerate(ws) if i not in gone)
        out.append((d, len(ws), len(gone), hashlib.sha256(kept.encode()).hexdigest()))
    return sorted(out)


def test_words_are_those_of_split():
    texts = ["", None, " a  b\tc\n", "é\x00x y\xa0z", "one", "\x0b\x0c \r", "long " * 700_000 + "end"]
    w = W.words(pa.array(texts), W.byte_table())
    for i, t in enumerate(texts):
        assert [w.bytes(k) for k in range(w.first[i], w.first[i + 1])] == (t or "").encode().split()
    assert len({*w.hash.tolist()}) == len({w.bytes(k) for k in range(len(w.hash))} if len(w.hash) < 1000 else {w.bytes(k) for k in [*range(12), len(w.hash) - 1]})


def test_matching_statistics():
    rng = random.Random(2)
    a = S.SuffixAutomaton()
    strings = [[rng.randrange(3) for _ in range(rng.randrange(1, 15))] for _ in range(12)]
    for s in strings:
        a.append(s)
    known = {tuple(s[i:j]) for s in strings for i in range(len(s)) for j in range(i + 1, len(s) + 1)}
    query = [rng.randrange(3) for _ in range(200)]
    assert a.statistics(query) == [max((n for n in range(k + 2) if tuple(query[k + 1 - n : k + 1]) in known), default=0) for k in range(200)]


@pytest.mark.parametrize("span,gram", [(50, 10), (8, 3)])
def test_against_all_windows(spark, span, gram):
    rng = random.Random(7)
    make = lambda n: [f"w{rng.randrange(400)}" for _ in range(n)]
    passage, rows = make(60), []
    for i in range(60):
        body = make(rng.randrange(0, 150))
        if i % 3 == 0:
            body[len(body) // 2 : len(body) // 2] = passage
        if i % 7 == 0:
            body += passage[:55] + passage[3:]
        rows.append((i, rng.choice([" ", "\n", "  "]).join(body), "n"))
    rows += [(100 + i, rows[i][1], "copy") for i in range(5)] + [(3, rows[3][1], "again"), (200, None, "null"), (201, "a b", "short"), (202, "ab " * 120, "loop"), (203, "ab " * 130, "loop")]
    rows += [(300 + i, " ".join(rows[5][1].split() + ["tail", str(i)]), "near") for i in range(6)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, owner string").repartition(6)
    got = sorted((r.doc_id, r.n_words, r.n_removed, r.kept_sha256) for r in S.repeated_spans(docs, span, gram).collect())
    assert got == plain(rows, span)


def test_empty_table(spark):
    assert S.repeated_spans(spark.createDataFrame([], "doc_id long, text string")).count() == 0
