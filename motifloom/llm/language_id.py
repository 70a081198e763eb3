"""Language identification by prediction by partial matching.

Each language has a tree of byte contexts, of up to ``DEPTH`` bytes inside a word, with frozen counts. A symbol is coded in
the longest context that the language knows: there with count / (total + kinds), or by an escape, kinds / (total +
kinds), in the next shorter one; after the shortest, one of 256 bytes. No symbols are excluded after an escape. A
text's code length in a language is the sum over all its words; the shortest wins, and the score is the winner's share
of the probability 2 ** -length.

The trees are fitted on a bounded sample: ``SAMPLE`` whole documents a language on average, chosen by a
hash of doc_id. Code lengths are computed once for every distinct context and symbol of a batch.
Scoring has no shuffle; the trees are broadcast, their size being bounded by the sample.

Defined results: null text or one without a letter is ``und`` with score 0, as is everything if nothing can
be learned; equal code lengths give the first language in order of name; a null doc_id counts as the empty string in the
hash that splits the rows; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from motifloom.llm import contexts as C
from motifloom.llm.common import documents
from motifloom.llm.words import byte_table, slices, words

DEPTH, SAMPLE, UNKNOWN, MOST_BITS = 5, 1500, "und", 8.0
BATCH_BYTES = 1 << 21


def held_out(doc_id: Column, parts: int, part: int) -> Column:
    """Whether the CRC-32 of the id as text leaves ``part`` when divided by ``parts``."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit(""))) % parts == part


def count_contexts(depth: int):
    """Over (lang, text): (lang, key, n) of the longest contexts of all symbols."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (part for batch in batches for part in slices(batch)):
            lang, number = np.unique(np.array(b.column(0).to_pylist(), dtype=object).astype(str), return_inverse=True)
            w = words(b.column(1), byte_table())
            for k, name in enumerate(lang):
                own = np.flatnonzero(number[w.row] == k)
                if not len(own):
                    continue
                _, at, times = np.unique(w.hash[own], return_index=True, return_counts=True)
                at = own[at]
                key = C.keys(*C.flatten(w.buffer, w.start[at], w.end[at], byte_table()), depth)
                key, n = C.weighted(key, np.repeat(times, w.end[at] - w.start[at] + 1))
                yield pa.RecordBatch.from_arrays([pa.array([str(name)] * len(key)), pa.array(key.view(np.int64)), pa.array(n)], names=["lang", "key", "n"])

    return run


class Trees:
    """Frozen counts of all languages in shared sorted tables, a column a language."""

    def __init__(self, langs: list[str], lang: np.ndarray, key: np.ndarray, n: np.ndarray, depth: int):
        self.langs, self.depth, self.tables = langs, depth, []
        order = C.order_of(key)
        for k in range(depth + 1):
            own = order >= k
            cut = C.shorten(key[own], k)
            known, where = np.unique(cut, return_inverse=True)
            count = np.zeros((len(known), len(langs)))
            np.add.at(count, (where, lang[own]), n[own])
            context, above = np.unique(C.context_of(known), return_inverse=True)
            total, kinds = np.zeros((len(context) + 1, len(langs))), np.zeros((len(context) + 1, len(langs)))
            np.add.at(total, above, count)
            np.add.at(kinds, above, count > 0)
            self.tables.append((known, np.vstack([count, np.zeros(len(langs))]).astype(np.float32), context, total.astype(np.float32), kinds.astype(np.float32)))

    def bits(self, key: np.ndarray) -> np.ndarray:
        """Code length of each key's symbol in every language."""
        order, out = C.order_of(key), np.zeros((len(key), len(self.langs)))
        coding = np.ones(out.shape, dtype=bool)
        for k in range(self.depth, -1, -1):
            rows = np.flatnonzero(order >= k)
            known, count, context, total, kinds = self.tables[k]
            cut = C.shorten(key[rows], k)
            at, above = C.lookup(known, cut), C.lookup(context, C.context_of(cut))
            c, t, q = count[at], total[above], kinds[above]
            active = coding[rows] & (t > 0)
            chance = np.where(c > 0, c, q) / np.maximum(t + q, 1)
            out[rows] -= np.where(active, np.log2(np.where(active, chance, 1.0)), 0.0)
            coding[rows] &= ~(active & (c > 0))
        return out + 8.0 * coding


def learn(labelled: DataFrame, depth: int = DEPTH, sample: int = SAMPLE) -> Trees | None:
    """Trees from about ``sample`` documents of each language (columns doc_id, text, lang)."""
    labelled = labelled.filter("lang is not null and text is not null")
    sizes = sorted((r.lang, r.n) for r in labelled.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect())
    if not sizes:
        return None
    share = F.create_map(*[F.lit(x) for lang, n in sizes for x in (lang, min(1.0, sample / n))])
    draw = F.pmod(F.xxhash64(F.lit(11), "doc_id"), F.lit(1 << 30)) / F.lit(float(1 << 30))
    counted = labelled.filter(draw < share[F.col("lang")]).select("lang", "text").mapInArrow(count_contexts(depth), "lang string, key long, n long")
    table = counted.groupBy("lang", "key").agg(F.sum("n").alias("n")).toArrow()
    langs = [lang for lang, _ in sizes]
    number = np.array([langs.index(x) for x in table["lang"].combine_chunks().dictionary_encode().dictionary.to_pylist()] or [0])
    lang = number[table["lang"].combine_chunks().dictionary_encode().indices.to_numpy()] if table.num_rows else np.empty(0, np.int64)
    return Trees(langs, lang, table["key"].to_numpy().view(np.uint64), table["n"].to_numpy(), depth)


def predict(trees: Trees, column: pa.Array, lettered: np.ndarray) -> tuple[list[str], np.ndarray, np.ndarray]:
    """(language, share, bits per byte) of every text of a column."""
    table, n = byte_table(), len(column)
    w = words(column, table)
    at, inverse = C.distinct(w)
    symbols, offset = C.flatten(w.buffer, w.start[at], w.end[at], table)
    key, where = np.unique(C.keys(symbols, offset, trees.depth), return_inverse=True)
    bits = trees.bits(key)
    size = w.end[at] - w.start[at] + 1
    first = np.cumsum(size) - size
    total = np.zeros((n, len(trees.langs)))
    for k in range(len(trees.langs)):
        per_word = np.add.reduceat(bits[where, k], first) if len(at) else np.empty(0)
        total[:, k] = np.bincount(w.row, per_word[inverse], minlength=n)
    best = np.argmin(total, axis=1)
    least = total[np.arange(n), best]
    share = 1 / np.exp2(np.maximum(least[:, None] - total, -1000)).sum(axis=1)
    length = np.bincount(w.row, (w.end - w.start) + 1, minlength=n)
    names = [trees.langs[i] if ok else UNKNOWN for i, ok in zip(best, lettered)]
    return names, np.where(lettered, share, 0.0), least / np.maximum(length, 1)


def has_letter(text: Column) -> Column:
    return F.coalesce(text.rlike(r"\p{L}"), F.lit(False))


def identify(docs: DataFrame, trees: Trees | None) -> DataFrame:
    """doc_id, lang_pred, score and code_bits (the winner's bits per byte) of every document."""
    if trees is None:
        return docs.select("doc_id", F.lit(UNKNOWN).alias("lang_pred"), F.lit(0.0).alias("score"), F.lit(None).cast("double").alias("code_bits"))
    model = docs.sparkSession.sparkContext.broadcast(trees)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (part for batch in batches for part in slices(batch, 1, BATCH_BYTES)):
            names, share, bits = predict(model.value, b.column(1), b.column(2).to_numpy(zero_copy_only=False))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(names, pa.string()), pa.array(share), pa.array(bits)], names=["doc_id", "lang_pred", "score", "code_bits"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text", has_letter(F.col("text")).alias("lettered")).mapInArrow(run, f"doc_id {kind}, lang_pred string, score double, code_bits double")


def keep_identified(docs: DataFrame, trees: Trees | None, least: float = 0.5, most_bits: float = MOST_BITS) -> DataFrame:
    """``docs`` without those whose language is unknown, has a share below ``least``, or codes them with over ``most_bits`` bits a byte.

    The share only compares the learned languages with one another, so text of no learned language has a winner too. Its code length
    tells it apart: a text that its best language codes longer than the 8 bits a byte of no model at all (random letters, other scripts,
    encoded data) is in none of them. All columns stay.
    """
    if trees is None:
        return docs.limit(0)
    model, at = docs.sparkSession.sparkContext.broadcast(trees), docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (part for batch in batches for part in slices(batch, at, BATCH_BYTES)):
            _, share, bits = predict(model.value, b.column(at), np.ones(b.num_rows, dtype=bool))
            yield b.filter(pa.array((share >= least) & (bits <= most_bits)))

    return docs.filter(has_letter(F.col("text"))).mapInArrow(run, docs.schema)


def op5_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir, "doc_id", "text", "lang")
    trees = learn(docs.filter(~held_out(F.col("doc_id"), 3, 1)))
    return identify(docs, trees).select("doc_id", held_out(F.col("doc_id"), 3, 1).alias("held_out"), "lang_pred", "score", "code_bits")
