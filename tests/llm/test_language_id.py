"""Code lengths against a plain implementation, and held-out accuracy."""

import base64
import math
import random
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import zlib
from motifloom.llm import contexts as C, language_id as L, words as W

WORDS = {"aa": ["banana bandana", "nana an"], "bb": ["xyxy yx", "yyy x xy"]}


def plain_counts(texts, depth):
    tree = defaultdict(Counter)
    for t in texts:
        for w in t.encode().split():
            s = b" " + w + b" "
            for i in range(1, len(s)):
                for k in range(0, min(i, depth) + 1):
                    tree[s[i - k : i]][s[i]] += 1
    return tree


def plain_bits(tree, text, depth):
    total = 0.0
    for w in text.encode().split():
        s = b" " + w + b" "
        for i in range(1, len(s)):
            for k in range(min(i, depth), -1, -1):
                here = tree.get(s[i - k : i])
                if not here:
                    continue
                t, q = sum(here.values()), len(here)
                if here[s[i]]:
                    total -= math.log2(here[s[i]] / (t + q))
                    break
                total -= math.log2(q / (t + q))
            else:
                total += 8
    return total


def test_code_lengths():
    rows = []
    for b in [pa.RecordBatch.from_pydict({"lang": [k for k, v in WORDS.items() for _ in v], "text": [t for v in WORDS.values() for t in v]})]:
        for out in L.count_contexts(4)(iter([b])):
            rows += list(zip(*[c.to_pylist() for c in out.columns]))
    trees = L.Trees(["aa", "bb"], np.array([["aa", "bb"].index(r[0]) for r in rows]), np.array([r[1] for r in rows], np.int64).view(np.uint64), np.array([r[2] for r in rows]), 4)
    for text in ("banana", "xy nab", "zé qq", "nan  yx\n"):
        w = W.words(pa.array([text]), W.byte_table())
        got = trees.bits(C.keys(*C.flatten(w.buffer, w.start, w.end, W.byte_table()), 4)).sum(axis=0)
        assert np.allclose(got, [plain_bits(plain_counts(WORDS[k], 4), text, 4) for k in ("aa", "bb")], rtol=1e-5)


def test_held_out_accuracy_and_edge_cases(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text", "lang")
    trees = L.learn(docs.filter(~L.held_out(docs["doc_id"], 3, 1)))
    rows = L.identify(docs, trees).join(docs.select("doc_id", "lang"), "doc_id").collect()
    tested = [r for r in rows if zlib.crc32(str(r.doc_id).encode()) % 3 == 1]
    assert len(rows) == 1000 and sum(r.lang_pred == r.lang for r in tested) / len(tested) > 0.97
    odd = spark.createDataFrame([(1, None, "en"), (2, "12 % 3", "de"), (3, "", None), (None, "the and of", None), (4, "é", "x"), (4, "é", "x")], "doc_id long, text string, lang string")
    got = [(r.doc_id, r.lang_pred, r.score) for r in L.identify(odd, trees).collect()]
    assert [g[1] for g in got[:3]] == ["und"] * 3 and got[3][1] == "en" and all(0 <= g[2] <= 1 for g in got) and len(got) == 6
    none = spark.createDataFrame([], odd.schema)
    assert L.learn(none) is None and L.identify(none, None).count() == 0 and L.identify(none, trees).count() == 0


def test_text_of_no_learned_language_is_rejected(spark):
    rng, letters = random.Random(3), "abcdefghijklmnopqrstuvwxyz"
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    junk = [" ".join("".join(rng.choices(letters, k=rng.randrange(2, 10))) for _ in range(60)), base64.b64encode(rng.randbytes(600)).decode(), "敏捷的棕色狐狸跳过懒狗 " * 10, "Съешь же ещё этих мягких булок да выпей чаю " * 5]
    odd = spark.createDataFrame([(90_000 + i, t, "en", "s", len(t)) for i, t in enumerate(junk)], docs.schema)
    both = docs.unionByName(odd)
    trees = L.learn(docs)
    assert {r.lang_pred for r in L.identify(odd, trees).collect()} <= {"en", "de", "es", "fr"}
    kept = {r.doc_id for r in L.keep_identified(both, trees).collect()}
    assert kept == {r.doc_id for r in docs.collect()}
