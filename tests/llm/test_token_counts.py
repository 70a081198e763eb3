"""Edited trees against encoding the edited text anew."""

import random

from motifloom.llm import token_counts as T
from motifloom.llm.tokens import TextEncoder

PIECES = ["word", " ", "  ", "\n", "\n\n", "\t", ".", "!!", "12", "é", "'s", "don't", " a", "日本", " ", "  x", "A"]


def test_random_edits_equal_encoding_anew():
    rng, encoder = random.Random(5), TextEncoder()
    counts = T.Counts(encoder, entries=50)
    for case in range(300):
        text = "".join(rng.choice(PIECES) for _ in range(rng.choice([0, 1, 5, 40, 400])))
        tree = T.TokenTree(text, counts)
        for _ in range(8):
            a = rng.randrange(len(text) + 2)
            z = a + rng.choice([0, 0, 1, 3, 30])
            put = "".join(rng.choice(PIECES) for _ in range(rng.choice([0, 1, 3, 200 if case % 20 == 0 else 4])))
            tree.edit(a, z, put)
            text = text[:a] + put + text[z:]
            assert tree.text() == text
            assert [p for leaf in tree.leaves for p in leaf] == T.SPLIT.findall(text)
            assert tree.n_tokens == len(encoder.encode(text)) // 4 and tree.n_chars == len(text)


def test_only_the_region_is_split_again():
    tree = T.TokenTree("some words in a row " * 5000, T.Counts(TextEncoder()))
    tree.edit(50_000, 50_003, "other")
    assert tree.touched < 8


def test_table(spark):
    rows = [(1, "One two  three", "en", "s"), (2, None, None, None), (2, "", "de", "s"), (3, "x" * 100_000, "fr", "t")]
    docs = spark.createDataFrame([(*r, "extra") for r in rows], "doc_id long, text string, lang string, source string, tokens_before string")
    got = sorted(T.count_edited(T.usual_edits(docs)).collect())
    encoder, want = TextEncoder(), []
    for d, t, lang, source in rows:
        t = t or ""
        n, e = len(t) // 3, f"{lang or ''}: " + t
        e = e[:n] + e[n + 40 :]
        e = e[: 2 * n] + "[masked]" + e[2 * n + 8 :] + f"\nSource: {source or ''}"
        want.append((d, len(encoder.encode(t)) // 4, len(encoder.encode(e)) // 4, len(e)))
    assert [tuple(r)[:4] for r in got] == sorted(want)
    odd = spark.createDataFrame([(1, "ab", None), (2, "ab", [None, (5, None, None)])], "doc_id long, text string, edits array<struct<start:int,stop:int,put:string>>")
    assert [r.tokens_after for r in T.count_edited(odd).collect()] == [1, 1] and T.count_edited(odd.limit(0)).count() == 0


def depth(tree):
    return 0 if isinstance(tree, T.Leaf) else 1 + max(depth(tree.left), depth(tree.right))


def test_special_tokens_under_edits():
    rng, encoder = random.Random(6), TextEncoder()
    counts = T.Counts(encoder)
    assert T.TokenTree("a<|endoftext|>b", counts).n_tokens == 3
    parts = ["<|endoftext|>", "<|endof", "text|>", "<|", "|>", " ", "  ", "\n", "word", "<", "a.", "!!"]
    for _ in range(300):
        text = "".join(rng.choice(parts) for _ in range(rng.choice([0, 2, 20, 200])))
        tree = T.TokenTree(text, counts)
        for _ in range(8):
            a = rng.randrange(len(text) + 2)
            z = a + rng.choice([0, 0, 1, 3, 14])
            put = "".join(rng.choice(parts) for _ in range(rng.choice([0, 1, 3])))
            tree.edit(a, z, put)
            text = text[:a] + put + text[z:]
            assert tree.text() == text and tree.n_tokens == len(encoder.encode(text)) // 4
            assert [p for leaf in tree.leaves for p in leaf] == T.split(text, tree.special)


def test_growth_in_one_place_keeps_the_tree_balanced():
    counts = T.Counts(TextEncoder())
    tree = T.TokenTree("some words in a row " * 4000, counts)
    before = {id(leaf) for leaf in tree._leaves(0)}
    tree.edit(40_000, 40_000, "and many more words " * 2000)
    assert len(before - {id(leaf) for leaf in tree._leaves(0)}) <= 3
    for k in range(3000):
        tree.edit(30_000 + k, 30_000 + k, " x y ")
    n = sum(1 for _ in tree._leaves(0))
    assert depth(tree.root) == tree.root.height <= 1.45 * n.bit_length() + 2
    assert tree.n_tokens == len(counts.encoder.encode(tree.text())) // 4


def test_long_runs(spark):
    runs = [" " * 1_000_000, "\n" * 1_000_000, "a" * 300_000, "x" + " " * 600_000 + "y"]
    docs = spark.createDataFrame([(i, t, "en", "s") for i, t in enumerate(runs)], "doc_id long, text string, lang string, source string").repartition(2)
    got = {r.doc_id: r.tokens_before for r in T.count_edited(T.usual_edits(docs)).collect()}
    from motifloom import _tokenizer_assets
    import tokenizers

    plain = tokenizers.Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    for i, t in enumerate(runs):
        ids = plain.encode(t, add_special_tokens=False).ids
        assert got[i] == len(ids) and TextEncoder().ids(t).tolist() == ids
