"""Packing against a plain re-encoding of every document."""

import random
import zlib

import numpy as np
import pyarrow.parquet as pq
from motifloom.llm import packing, tokens
from tokenizers import Tokenizer


LIBRARY = Tokenizer.from_file(tokens.default_path())


def expected(text):
    return [*LIBRARY.encode(text or "", add_special_tokens=False).ids, 1]


TEXTS = ["", None, "one", "Two  spaces and\ttab \n line ", " lead", "x" * 50, "naïve café — dash " * 30, "word " * 3000, "a b   c", "it's 12,345.6  !!", "\u2028a\u00a0b\u3000 \x1cc\x85", "x<|endoftext|> y", "日本語 テキスト 🎉🎉", "\r\n\r\n", "١٢٣ ½ ²"]


def test_every_id_in_one_piece_and_no_padding(spark):
    docs = spark.createDataFrame([(i, t, "en") for i, t in enumerate(TEXTS * 5)], "doc_id long, text string, sequence_id string").repartition(3)
    rows = packing.pack(docs, with_ids=True).collect()
    by_doc, by_sequence = {}, {}
    for r in rows:
        by_doc.setdefault(r.doc_id, []).append(r)
        by_sequence.setdefault(r.sequence_id, []).append(r)
        assert r.ids_crc32 == zlib.crc32(np.array(r.ids, "<u4").tobytes()) and r.length == len(r.ids) > 0
    assert len(by_doc) == len(TEXTS) * 5
    for doc_id, pieces in by_doc.items():
        pieces.sort(key=lambda r: r.start)
        want = expected(TEXTS[doc_id % len(TEXTS)])
        assert [i for r in pieces for i in r.ids] == want and all(r.doc_tokens == len(want) for r in pieces)
    for pieces in by_sequence.values():
        pieces.sort(key=lambda r: r.offset)
        at = 0
        for r in pieces:
            assert r.offset == at
            at += r.length
        assert at == 2048 or at & (at - 1) == 0


def test_level_minimises_sum_of_squares():
    rng = np.random.default_rng(1)
    packer = packing.Packer(64)
    for k in range(400):
        size = int(rng.integers(1, 64))
        counts = {h: int(c) for h, c in enumerate(packer.count) if c}
        chosen = packer.level_for(size)

        def squares(level):
            after = dict(counts)
            if level:
                after[level] -= 1
            if level + size < 64:
                after[level + size] = after.get(level + size, 0) + 1
            return sum(v * v for v in after.values())

        assert squares(chosen) == min(squares(h) for h in [0, *[h for h in counts if h + size <= 64]])
        list(packer.add(k, bytes(4 * size)))


def test_empty_table_gives_no_rows(spark):
    assert packing.pack(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_too_many_open_windows_are_flushed():
    packer, got = packing.Packer(64, max_open=3), []
    for k in range(50):
        got += list(packer.add(k, bytes(4 * 33)))
    got += list(packer.flush())
    assert sum(len(p[2]) // 4 for s in got for p in s) == 50 * 33


def test_ids_equal_the_other_librarys():
    encoder = tokens.TextEncoder()
    texts = TEXTS + pq.read_table("/root/testdata/sf0.001/documents.parquet", columns=["text"])["text"].to_pylist()
    for t in texts:
        assert encoder.ids(t or "").tolist() == expected(t)[:-1], t


def test_few_windows_are_taken_apart_at_the_end():
    rng = random.Random(2)
    for n in (300, 3000):
        packer, total, sequences = packing.Packer(), 0, []
        for d in range(n):
            size = min(20_000, int(rng.lognormvariate(6.5, 0.9)) + 1)
            total += size
            sequences += packer.add(d, d.to_bytes(4, "little") * size)
        sequences += packer.flush()
        lengths = [sum(len(p[2]) for p in s) // 4 for s in sequences]
        assert sum(lengths) == total and packer.cut_tokens < 0.06 * total
        assert all(x == 2048 or x & (x - 1) == 0 for x in lengths) and sum(x < 2048 for x in lengths) <= 11
        seen = sorted((p[0], p[1], len(p[2]) // 4) for s in sequences for p in s)
        for (d, start, size), (e, begin, _) in zip(seen, [*seen[1:], (None, 0, 0)]):
            assert begin == (start + size if e == d else 0)


def test_long_white_space(spark):
    text = "x" + " " * 1_000_000 + "y"
    ids = expected(text)
    rows = packing.pack(spark.createDataFrame([(1, text)], "doc_id long, text string"), with_ids=True).orderBy("start").collect()
    assert [i for r in rows for i in r.ids] == ids and rows[0].doc_tokens == len(ids)
