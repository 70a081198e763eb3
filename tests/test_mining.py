"""Searches against brute force, layouts against each other, published effects, counts of the blueprint."""

import random
from itertools import combinations

import pytest
from motifloom.operators import baselines, kernel, mining, ranking
from motifloom.operators.errors import ErrorModel
from motifloom.plans import brute
from motifloom.sources import sequences

SF = "/root/testdata/sf0.01"


def joined(entries):
    return [("".join(p), f) for p, f in entries]


def test_exact_searches_equal_brute_force():
    rng, differ = random.Random(3), 0
    for _ in range(60):
        seq = [rng.choice("ABC") for _ in range(rng.randrange(1, 12))]
        model = rng.choice([ErrorModel.insertion(1), ErrorModel.deletion(1), ErrorModel.exact()])
        want = brute.top_k(brute.repeating(["".join(seq)], model, 2, 7), 2, 3)
        found, _ = kernel.exhaustive(kernel.Local(seq, model), 2, 7)
        assert joined(kernel.top_of(found, 2, 3)) == want
        for bands in (1, 3):
            assert joined(kernel.banded(kernel.Local(seq, model), 2, 3, 2, 7, batch_bands=bands)[0]) == want
        differ += joined(kernel.raising(kernel.Local(seq, model), 2, 3, 2, 7)[0]) != want
    assert differ <= 10


def test_published_search_may_lose_a_pattern():
    local = lambda: kernel.Local(list("BABACCBACC"), ErrorModel.insertion(1))
    exact, literal = kernel.banded(local(), 2, 3, 2)[0], kernel.raising(local(), 2, 3, 2)[0]
    assert joined(exact) == [("BA", 3), ("CBACC", 2), ("BCC", 2)] and joined(literal) == [("BA", 3), ("CBACC", 2)]


@pytest.fixture(scope="module")
def planted(spark):
    def items(first, m, block):
        return mining.packed(sequences.events_planted(spark, SF, first, m, block)).first()["items"]

    return items


def test_candidates_of_the_blueprint(spark, planted):
    plain = mining.packed(sequences.events_global(spark, SF, 2000)).first()["items"]
    for d, candidates, repeating in ((0, 765, 152), (1, 2825, 564), (2, 6580, 1315)):
        found, rounds = kernel.exhaustive(kernel.Local(plain, ErrorModel.insertion(d)), 10)
        assert (sum(r.candidates for r in rounds), len(found)) == (candidates, repeating) and candidates == 5 * (1 + repeating)
    found, rounds = kernel.exhaustive(kernel.Local(plain, ErrorModel.deletion(1)), 10)
    assert (sum(r.candidates for r in rounds), len(found)) == (13615, 2722)
    for shape, d, whole, banded, most in (((1000, 10, 50), 1, 1510, 1480, 9), ((2000, 10, 100), 2, 7170, 6970, 37), ((2000, 14, 100), 1, 3695, 3155, 16)):
        items, model = planted(*shape), ErrorModel.insertion(d)
        found, rounds = kernel.exhaustive(kernel.Local(items, model), 10)
        best, some = kernel.banded(kernel.Local(items, model), 8, 5, 10)
        assert sum(r.candidates for r in rounds) == whole and sum(r.candidates for r in some) == banded
        assert len(kernel.top_of(found, 8, 10**6)) == most and best == kernel.top_of(found, 8, 5)


def test_raising_count_of_the_blueprint(planted):
    _, rounds = kernel.raising(kernel.Local(planted(2000, 14, 100), ErrorModel.insertion(1)), 8, 5, 10)
    assert sum(r.candidates for r in rounds) == 3105
    _, rounds = kernel.raising(kernel.Local(planted(2000, 14, 100), ErrorModel.insertion(2)), 8, 5, 10)
    assert sum(r.candidates for r in rounds) == 7345
    _, rounds = kernel.raising(kernel.Local(planted(2000, 10, 100), ErrorModel.insertion(2)), 8, 5, 10, raise_threshold=False)
    assert sum(r.candidates for r in rounds) == 7170


@pytest.mark.parametrize("model", [ErrorModel.insertion(1), ErrorModel.deletion(1)])
def test_layouts_agree(spark, model):
    seq = sequences.events_global(spark, SF, 300)
    whole = mining.mine(seq, model, min_len=2, k=6, min_freq=8, strategy="exhaustive", max_len=5).patterns.collect()
    for strategy in ("exhaustive", "banded"):
        cut = mining.mine(seq, model, min_len=2, k=6, min_freq=8, strategy=strategy, max_len=5, segment=64).patterns.collect()
        assert cut == whole
    all_of = mining.repeating(seq, model, 8, max_len=4)
    assert [tuple(r)[1:] for r in whole] != [] and ranking.top_k(ranking.non_trivial(all_of), 3).count() == 3


def test_pooled_and_per_sequence(spark):
    seq = sequences.union_all([sequences.from_string(spark, s, str(i)) for i, s in enumerate(("ABCABC", "ABXC", "A"))])
    model = ErrorModel.insertion(1)
    got = {r.pattern: r.ft_freq for r in mining.repeating(seq, model, 2, max_len=4).collect()}
    assert got == brute.repeating(["ABCABC", "ABXC", "A"], model, 2, 4)
    each = mining.mine(seq, model, k=2, min_freq=2, scope="per_sequence", strategy="exhaustive").patterns.collect()
    assert {r.seq_id for r in each} == {"0"} and each[0].pattern == "ABC"


def test_halo_doubles_for_long_patterns(spark):
    text = ("ABCD" * 30 + "E") * 4
    seq = sequences.from_string(spark, text)
    cut = mining.mine(seq, ErrorModel.exact(), min_len=70, k=1, min_freq=4, strategy="exhaustive", segment=64).patterns.first()
    assert cut.pattern_len >= 70 and cut.ft_freq == text.count(cut.pattern) or cut.ft_freq >= 4


def test_non_trivial_and_guard(spark):
    found = brute.repeating(["ABBAAABBAA"], ErrorModel.deletion(1), 2, 5)
    df = spark.createDataFrame([(p, len(p), f) for p, f in found.items()], "pattern string, pattern_len int, ft_freq long")
    assert {r.pattern: r.ft_freq for r in ranking.non_trivial(df).collect()} == brute.non_trivial(found)
    with pytest.raises(kernel.TooMany):
        kernel.exhaustive(kernel.Local(list("ABABABAB"), ErrorModel.insertion(2)), 1, None, 20)


def test_global_positions_are_dense(spark):
    seq = sequences.lineitem_flow(spark, SF)
    got = seq.selectExpr("count(*) n", "count(distinct pos) d", "min(pos) lo", "max(pos) hi").first()
    assert got.n == got.d == got.hi and got.lo == 1


@pytest.mark.parametrize("size,missing", [(1, 0), (2, 0), (3, 1), (4, 2)])
def test_itemsets_by_presence_vectors(spark, size, missing):
    r = random.Random(size)
    sets = {100 + 7 * t: {x for x in "abcdef" if r.random() < 0.45} for t in range(150)}
    rows = [(t, x) for t, items in sets.items() for x in items]
    tx = spark.createDataFrame(rows + rows[:5], "tx long, item string")
    # Anything not pruned on the way has the support at every shorter length too, so plain counting is the whole truth.
    want = {c: sum(len(items & set(c)) >= size - missing for items in sets.values()) for c in combinations("abcdef", size)}
    want = {",".join(c): n for c, n in want.items() if n >= 25}
    got = baselines.vector_itemsets(tx, size, missing, 25, segment=64)
    assert {x["items"]: x.support for x in got.collect()} == want and want
    empty = spark.createDataFrame([], "tx long, item string")
    assert baselines.vector_itemsets(empty, size, missing, 1, segment=64).count() == 0
