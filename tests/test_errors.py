"""Recurrences against the definitions, in both renderings, and the worked examples."""

import random

import pytest
from motifloom.functions import bits as B, patterns as P
from motifloom.operators import errors as E
from motifloom.operators.errors import ErrorModel
from motifloom.plans import brute
from pyspark.sql import functions as F

SEQUENCE = "ABCDABCACDEEABCCDEAC"


def marks(seq, x):
    return "".join("01"[c == x] for c in seq)


def ints(seq):
    return {x: sum(1 << i for i, c in enumerate(seq) if c == x) for x in set(seq) | set("ABCDE")}


def integer_starts(seq, pattern, model):
    at, valid = ints(seq), (1 << len(seq)) - 1
    state = model.root(at[pattern[0]], valid)
    for m, x in enumerate(pattern[1:], 1):
        state = model.extend(state, at[pattern[0]], at[x], m, valid)
    return {i + 1 for i in range(len(seq)) if state[1] >> i & 1}


def test_integer_rendering_equals_definitions():
    rng = random.Random(1)
    for _ in range(6000):
        seq = "".join(rng.choice("ABC") for _ in range(rng.randrange(1, 14)))
        pattern = "".join(rng.choice("ABC") for _ in range(rng.randrange(1, 7)))
        for model in (ErrorModel.insertion(rng.randrange(4)), ErrorModel.deletion(rng.randrange(4))):
            assert integer_starts(seq, pattern, model) == brute.starts(seq, pattern, model), (seq, pattern, model)


@pytest.mark.parametrize("n", [1, 20, 63, 64, 65, 128])
def test_column_bits(spark, n):
    rng = random.Random(n)
    a, b = ("".join(rng.choice("01") for _ in range(n)) for _ in range(2))
    x, y = B.from_bitstring(a), B.from_bitstring(b)
    columns, want = [], []
    for s in (0, 1, 5, 63, 64, 65, 200):
        for fill in (0, 1):
            columns.append(B.to_bitstring(B.lshift(x, s, n, fill), n))
            want.append((a + "01"[fill] * s)[s : s + n])
    columns += [B.to_bitstring(B.band(x, y), n), B.to_bitstring(B.bor(x, y), n), B.to_bitstring(B.bnot(x, n), n)]
    want += ["".join("01"[p == q == "1"] for p, q in zip(a, b)), "".join("01"["1" in (p, q)] for p, q in zip(a, b)), "".join("10"[int(p)] for p in a)]
    row = spark.range(1).select(*[c.alias(f"c{i}") for i, c in enumerate(columns)], B.popcount(x).alias("n"), B.positions(x).alias("p")).first()
    assert list(row)[:-2] == want and row.n == a.count("1") and row.p == [i + 1 for i, c in enumerate(a) if c == "1"]


def test_worked_examples(spark):
    n = len(SEQUENCE)
    m = {x: B.from_bitstring(marks(SEQUENCE, x)) for x in "ABCDE"}
    show = lambda c: spark.range(1).select(B.to_bitstring(c, n)).first()[0]
    ab = E.insertion_planes([m["A"], m["B"]], 1, n)
    abc = E.insertion_planes([m["A"], m["B"], m["C"]], 1, n)
    assert show(ab[0]) == show(abc[0]) == "10001000000010000000"
    assert show(ab[1]) == "0" * 20 and show(abc[1]) == "00000000000010000000"
    assert show(E.union_of(abc)) == "10001000000010000000"
    assert show(E.deletion_planes([m["B"]], 1, n)[1]) == "10111011111110111111"
    assert show(E.deletion_planes([m["B"], m["C"]], 1, n)[1]) == "00100010100000110001"
    assert show(E.deletion_planes([m["B"], m["C"], m["D"]], 1, n)[1]) == "00100100100001010000"
    assert brute.starts("ABCDABCA", "ABCA", ErrorModel.insertion(2)) == {1, 5} and brute.starts("ABCDABCA", "BCAC", ErrorModel.insertion(2)) == {2}
    assert brute.starts("ABCBCA", "BCDA", ErrorModel.deletion(1)) == {4} and brute.starts("ABCBCA", "BCDA", ErrorModel.deletion(3)) == {2, 4}
    assert len(brute.starts("ABBAAABBAA", "AABB", ErrorModel.deletion(1))) == 3 > len(brute.starts("ABBAAABBAA", "ABB", ErrorModel.deletion(1))) == 2


def test_column_rendering_equals_definitions(spark):
    rng, columns, want = random.Random(4), [], []
    for _ in range(10):
        seq = "".join(rng.choice("ABC") for _ in range(rng.choice([5, 12, 64, 66])))
        pattern = "".join(rng.choice("ABC") for _ in range(rng.randrange(1, 5)))
        items = [B.from_bitstring(marks(seq, x)) for x in pattern]
        for model in (ErrorModel.insertion(2), ErrorModel.deletion(2)):
            for planes in ("direct", "incremental"):
                columns.append(B.positions(E.mask(items, model, len(seq), planes)))
                want.append(sorted(brute.starts(seq, pattern, model)))
    for k in range(0, len(columns), 8):
        assert list(spark.range(1).select(*[c.alias(f"c{i}") for i, c in enumerate(columns[k : k + 8])]).first()) == want[k : k + 8]


def test_containment_and_least_errors(spark):
    rng, rows = random.Random(2), []
    for _ in range(300):
        rows.append((list(rng.choice("AB") for _ in range(rng.randrange(1, 5))), list(rng.choice("AB") for _ in range(rng.randrange(1, 9)))))
    df = spark.createDataFrame(rows, "a array<string>, b array<string>")
    got = df.select("a", "b", P.is_subsequence(F.col("a"), F.col("b")), P.is_subpattern(F.col("a"), F.col("b")), P.least_insertions(F.col("a"), F.col("b")), P.least_deletions(F.col("a"), F.col("b"))).collect()
    for a, b, sub, near, ins, dele in got:
        it = iter(b)
        assert sub == all(x in it for x in a) and near == ("".join(a) in "".join(b))
        fits = [e for e in range(len(b)) if 1 in brute.starts("".join(b), "".join(a), ErrorModel.insertion(e))]
        assert ins == (fits[0] if fits else None)
        fits = [e for e in range(len(a)) if 1 in brute.starts("".join(b), "".join(a), ErrorModel.deletion(e))]
        if dele is None:
            assert not fits
        elif len(a) - dele <= len(b):
            assert dele == fits[0]
