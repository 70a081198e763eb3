"""Benchmark decontamination: rare n-gram seeds, then Smith-Waterman alignment of words.

The benchmark is the bounded side: it is read in blocks of at most ``BLOCK_BYTES`` of text, however large it is, and a
block's seeds are broadcast. A first scan counts in how many documents each seed occurs. An item keeps the seeds that
at most ``RARE`` of all documents hold, and always those not above its own median, so that a passage which leaked into
a large part of the corpus keeps seeds as well. A second scan finds documents with rare seeds and aligns the item with
the neighbourhood of the hits. Both scans are map-only but for one small sum, so no document is moved and no key can be hot.

The score is the best local alignment (match +2, mismatch and gap -1) as a share of the item's perfect score: 1 for a
verbatim copy, about 0.7 where every seventh word was changed. Pairs of at least ``THRESHOLD`` are leaks.

Words are runs of letters, digits and bytes outside ASCII, in lower case. Defined results: items with fewer words than a seed
and null texts match nothing; a document that repeats an item is one row with its best alignment (the
first of equal ones); repeated doc_ids give a row each; empty tables give no rows; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from motifloom.llm import contexts as C
from motifloom.llm.common import documents
from motifloom.llm.words import byte_table, runs, slices, whole, words

SEED, RARE, THRESHOLD, BLOCK_BYTES = 3, 0.001, 0.5, 1 << 23
MATCH, MISMATCH, GAP = 2, -1, -1
TABLE = byte_table(lower=True, words_only=True)
FILTER_BITS = 22


class Seeds:
    """Seeds of a block of items: sorted hashes, and for each the (item, offset) places."""

    def __init__(self, ids: list, texts: list, size: int = SEED):
        w = words(pa.array(texts, pa.string()), TABLE)
        self.ids, self.size = ids, size
        self.items = [w.hash[w.first[i] : w.first[i + 1]] for i in range(len(ids))]
        at = np.flatnonzero(whole(w, size))
        gram = runs(w, size)[at]
        order = np.argsort(gram, kind="stable")
        self.gram, self.item, self.offset = gram[order], w.row[at][order], (at - w.first[w.row[at]])[order]
        self.keys, self.begin = np.unique(self.gram, return_index=True)
        self.begin = np.append(self.begin, len(self.gram))
        self._set_filter()

    def _set_filter(self) -> None:
        self.filter = np.zeros(1 << FILTER_BITS, dtype=bool)
        self.filter[(self.keys >> np.uint64(64 - FILTER_BITS)).astype(np.int64)] = True

    def find(self, gram: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(places in ``gram``, number of the seed) of all hits."""
        maybe = np.flatnonzero(self.filter[(gram >> np.uint64(64 - FILTER_BITS)).astype(np.int64)])
        seed = C.lookup(self.keys, gram[maybe])
        return maybe[seed < len(self.keys)], seed[seed < len(self.keys)]

    def keep_rare(self, frequency: np.ndarray, limit: float) -> None:
        """Drops places whose seed is neither rare nor among the rarer half of its item's."""
        of_place = np.repeat(frequency, np.diff(self.begin))
        # Places by item, then frequency: an item's median is in the middle of its run.
        order = np.lexsort((of_place, self.item))
        held, first, n = np.unique(self.item[order], return_index=True, return_counts=True)
        ranked = of_place[order]
        median = np.zeros(len(self.ids))
        median[held] = (ranked[first + (n - 1) // 2] + ranked[first + n // 2]) / 2
        keep = (of_place <= limit) | (of_place <= median[self.item])
        self.gram, self.item, self.offset = self.gram[keep], self.item[keep], self.offset[keep]
        self.keys, self.begin = np.unique(self.gram, return_index=True)
        self.begin = np.append(self.begin, len(self.gram))
        self._set_filter()


def align(text: np.ndarray, item: np.ndarray) -> tuple[int, int, int]:
    """(score, end in text, end in item) of the best local alignment; the first of equal ones by item, then text."""
    row, place, best = np.zeros(len(text) + 1, dtype=np.int64), np.arange(len(text) + 1), (0, 0, 0)
    for j, word in enumerate(item):
        diagonal = row[:-1] + np.where(text == word, MATCH, MISMATCH)
        fresh = np.maximum(row + GAP, 0)
        fresh[1:] = np.maximum(fresh[1:], diagonal)
        row = np.maximum.accumulate(fresh - GAP * place) + GAP * place
        top = int(row.argmax())
        if row[top] > best[0]:
            best = (int(row[top]), top, j + 1)
    return best


def seed_frequency(model):
    """Over text: (seed, n) documents of the batch that hold each seed."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seeds = model.value
        for b in (part for batch in batches for part in slices(batch, 0)):
            w = words(b.column(0), TABLE)
            at = np.flatnonzero(whole(w, seeds.size))
            place, seed = seeds.find(runs(w, seeds.size)[at])
            pairs = np.unique(w.row[at[place]] * len(seeds.keys) + seed) if len(place) else place
            found, n = np.unique(pairs % max(len(seeds.keys), 1), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(found.astype(np.int64)), pa.array(n.astype(np.int64))], names=["seed", "n"])

    return run


def leaks_of(text: np.ndarray, hits: list[tuple[int, int]], item: np.ndarray, threshold: float) -> tuple | None:
    """Best alignment of ``item`` around its seed ``hits`` (place, offset) in ``text``: (score, text span, item span)."""
    starts = sorted(p - o for p, o in hits)
    need, best = threshold * MATCH * len(item), None
    spread = len(item)
    lo = hi = starts[0]
    for s in [*starts[1:], None]:
        if s is not None and s - hi <= spread:
            hi = s
            continue
        a, z = max(0, lo - spread), min(len(text), hi + 2 * spread)
        part = text[a:z]
        if MATCH * np.isin(item, part).sum() >= need:
            score, end, item_end = align(part, item)
            if score >= need and (best is None or score > best[0]):
                _, back, item_back = align(part[:end][::-1], item[:item_end][::-1])
                best = (score, a + end - back, a + end, item_end - item_back, item_end)
        if s is not None:
            lo = hi = s
    return best


def find_leaks(model, threshold: float):
    """Over (doc_id, text): leaks of the block's items."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seeds = model.value
        for b in (part for batch in batches for part in slices(batch)):
            w = words(b.column(1), TABLE)
            at = np.flatnonzero(whole(w, seeds.size))
            place, seed = seeds.find(runs(w, seeds.size)[at])
            hits: dict[tuple[int, int], list] = {}
            for p, s in zip(at[place].tolist(), seed.tolist()):
                row = int(w.row[p])
                for k in range(seeds.begin[s], seeds.begin[s + 1]):
                    hits.setdefault((row, int(seeds.item[k])), []).append((p - int(w.first[row]), int(seeds.offset[k])))
            rows = []
            for (row, i), found in hits.items():
                item = seeds.items[i]
                leak = leaks_of(w.hash[w.first[row] : w.first[row + 1]], found, item, threshold)
                if leak:
                    rows.append((row, seeds.ids[i], leak[0] / (MATCH * len(item)), *leak[1:], len(found)))
            if rows:
                columns = list(zip(*rows))
                yield pa.RecordBatch.from_arrays(
                    [b.column(0).take(pa.array(columns[0])), pa.array(columns[1], pa.int64()), pa.array(columns[2]), *[pa.array(c, pa.int32()) for c in columns[3:]]],
                    names=["doc_id", "item_id", "score", "doc_start", "doc_end", "item_start", "item_end", "seeds"],
                )

    return run


def leaks(docs: DataFrame, benchmark: DataFrame, threshold: float = THRESHOLD, rare: float = RARE, size: int = SEED, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """doc_id, item_id, score and the aligned word spans of every leak."""
    spark = docs.sparkSession
    kind = docs.schema["doc_id"].dataType.simpleString()
    schema = f"doc_id {kind}, item_id long, score double, doc_start int, doc_end int, item_start int, item_end int, seeds int"
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).filter("text is not null")
    blocks = max(1, -(-(items.agg(F.sum(F.octet_length("text"))).first()[0] or 0) // (block_bytes // 2)))
    n_docs, found = docs.count(), None
    for k in range(blocks):
        block = items.filter(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == k).orderBy("item_id", "text").collect()
        seeds = Seeds([r.item_id for r in block], [r.text for r in block], size)
        model = spark.sparkContext.broadcast(seeds)
        counted = docs.select("text").mapInArrow(seed_frequency(model), "seed long, n long").groupBy("seed").agg(F.sum("n").alias("n")).collect()
        frequency = np.zeros(len(seeds.keys), dtype=np.int64)
        for r in counted:
            frequency[r.seed] = r.n
        chosen = Seeds([r.item_id for r in block], [r.text for r in block], size)
        chosen.keep_rare(frequency, rare * n_docs)
        part = docs.select("doc_id", "text").mapInArrow(find_leaks(spark.sparkContext.broadcast(chosen), threshold), schema)
        found = part if found is None else found.unionAll(part)
    return found


def decontaminate(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """``docs`` without those that hold a leak; all columns stay. Rows that share a null or repeated doc_id go or stay each by its own text."""
    row = F.struct(F.col("doc_id").alias("id"), F.xxhash64("text").alias("text_hash"))
    bad = leaks(docs.select(row.alias("doc_id"), "text"), benchmark).select(F.col("doc_id.id").alias("bad_id"), F.col("doc_id.text_hash").alias("bad_text")).distinct()
    same = docs["doc_id"].eqNullSafe(bad["bad_id"]) & (F.xxhash64(docs["text"]) == bad["bad_text"])
    return docs.join(bad, same, "left_anti")


def op1_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return leaks(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/benchmark.parquet").select("item_id", "text"))
