"""Removal of long repeated word spans, decided by suffix automata of reference shards.

The reference is the corpus itself: of a window of ``span`` words, the document with the smallest doc_id that
holds it is the reference, and later documents lose the words that the window covers. A corpus is no bounded
thing to broadcast, so the automata are not sent to every task; shards are made so that a text meets
only the shards that can match it, and each automaton is built where its shard is:

1. Copies collapse: documents with the same word sequence are represented by the smallest doc_id.
2. Every window has an anchor, the least hash among its ``gram``-word runs. Neighbouring windows share
   anchors, so there is about one for each 20 words. Only anchors that occur in several contents go on, then
   only windows that do. Both are map-side combined minima, so a passage in a third of all rows is no hot task.
3. Maximal runs of such windows with one anchor are the segments (at most 2 * span - gram words). Equal ones are
   combined, whole words compared, and dealt to shards by anchor.
4. In a shard, segments stream in doc_id order against an online suffix automaton: where the matching
   statistic reaches ``span``, the window is in an earlier document; what is new is appended. Memory holds the
   automaton only, which is renewed between anchors once it is large.

Defined results: null or blank text has no words; repeated doc_ids: rows with the same id are distinct rows, none of them
earlier than another; a null doc_id counts as later than every other; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from motifloom.llm.common import documents, stored
from motifloom.llm.words import byte_table, runs, slices, whole, words

SPAN, GRAM, SHARD_WORDS = 50, 10, 300_000
LATEST = (1 << 63) - 1


class SuffixAutomaton:
    """Online suffix automaton of several word strings."""

    def __init__(self):
        self.next, self.link, self.length, self.words = [{}], [-1], [0], 0

    def append(self, string: list) -> None:
        nxt, link, length = self.next, self.link, self.length
        self.words += len(string)
        last = 0
        for c in string:
            at = nxt[last].get(c)
            if at is not None:  # the string so far is known already
                if length[at] == length[last] + 1:
                    last = at
                else:
                    last = self._split(last, at, c)
                continue
            new = len(nxt)
            nxt.append({})
            link.append(0)
            length.append(length[last] + 1)
            p = last
            while p >= 0 and c not in nxt[p]:
                nxt[p][c] = new
                p = link[p]
            if p >= 0:
                q = nxt[p][c]
                link[new] = q if length[q] == length[p] + 1 else self._split(p, q, c)
            last = new

    def _split(self, p: int, q: int, c) -> int:
        nxt, link, length = self.next, self.link, self.length
        clone = len(nxt)
        nxt.append(dict(nxt[q]))
        link.append(link[q])
        length.append(length[p] + 1)
        link[q] = clone
        while p >= 0 and nxt[p].get(c) == q:
            nxt[p][c] = clone
            p = link[p]
        return clone

    def statistics(self, string: list) -> list[int]:
        """For each word, how long the longest known string is that ends there."""
        nxt, link, length, out = self.next, self.link, self.length, []
        state = size = 0
        for c in string:
            while state and c not in nxt[state]:
                state = link[state]
                size = length[state]
            to = nxt[state].get(c)
            if to is not None:
                state, size = to, size + 1
            out.append(size)
        return out


def anchors(w, span: int, gram: int) -> tuple[np.ndarray, np.ndarray]:
    """(start words of whole windows, their anchors)."""
    least, width = runs(w, gram), 1
    target = span - gram + 1
    if len(w.hash) < span:
        return np.empty(0, np.int64), np.empty(0, np.uint64)
    while 2 * width <= target:
        least = np.minimum(least[:-width], least[width:])
        width *= 2
    if width < target:
        least = np.minimum(least[: len(least) - (target - width)], least[target - width :])
    start = np.flatnonzero(whole(w, span))
    return start, least[start]


def list_column(values: np.ndarray, counts: np.ndarray, kind: pa.DataType) -> pa.Array:
    offsets = np.concatenate([[0], np.cumsum(counts)]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(values).cast(kind))


def describe(span: int, gram: int):
    """Per document: number of words, digest of the joined words, distinct neighbouring anchors."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (part for whole_batch in batches for part in slices(whole_batch)):
            w = words(b.column(1), byte_table())
            digests = [hashlib.sha256(joined(w, i, j)).digest() for i, j in zip(w.first, w.first[1:])]
            start, anchor = anchors(w, span, gram)
            row = w.row[start]
            new = np.ones(len(start), dtype=bool)
            new[1:] = (anchor[1:] != anchor[:-1]) | (row[1:] != row[:-1])
            counts = np.bincount(row[new], minlength=b.num_rows)
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array(w.count()), pa.array(digests, pa.binary()), list_column(anchor[new].view(np.int64), counts, pa.int64())],
                names=["doc_id", "n_words", "digest", "anchors"],
            )

    return run


def candidate_windows(span: int, gram: int):
    """Per candidate document: starts (in words) and hashes of the windows with one of the given anchors."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (part for whole_batch in batches for part in slices(whole_batch, 2)):
            w = words(b.column(2), byte_table())
            start, anchor = anchors(w, span, gram)
            hashed, row = runs(w, span)[start], w.row[start]
            cut, wanted = np.searchsorted(row, np.arange(b.num_rows + 1)), b.column(3)
            keep = np.zeros(len(start), dtype=bool)
            for i in range(b.num_rows):
                keep[cut[i] : cut[i + 1]] = np.isin(anchor[cut[i] : cut[i + 1]].view(np.int64), wanted[i].values.to_numpy())
            start, hashed, row = start[keep], hashed[keep], row[keep]
            counts = np.bincount(row, minlength=b.num_rows)
            yield pa.RecordBatch.from_arrays(
                [b.column(0), b.column(1), list_column(start - w.first[row], counts, pa.int32()), list_column(hashed.view(np.int64), counts, pa.int64())],
                names=["row", "doc_id", "starts", "windows"],
            )

    return run


def segments(span: int, gram: int):
    """Per run of repeated windows with one anchor: (row, doc_id, anchor, first window, number of windows, its words)."""
    most = span - gram + 1

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (part for whole_batch in batches for part in slices(whole_batch, 2)):
            w = words(b.column(2), byte_table())
            start, anchor = anchors(w, span, gram)
            cut = np.searchsorted(w.row[start], np.arange(b.num_rows + 1))
            rows = []
            for i, (number, doc_id) in enumerate(zip(b.column(0).to_pylist(), b.column(1).to_pylist())):
                at = np.sort(b.column(3)[i].values.to_numpy())
                own = anchor[cut[i] : cut[i + 1]][at].view(np.int64)
                breaks = np.flatnonzero((np.diff(at) != 1) | (np.diff(own) != 0)) + 1
                # Periodic text repeats an anchor; its runs are cut, as a segment's windows are held in 64 bits.
                cuts = [(x, min(x + most, hi)) for lo, hi in zip([0, *breaks], [*breaks, len(at)]) for x in range(lo, hi, most)]
                for lo, hi in cuts:
                    first, n = int(at[lo]), int(hi - lo)
                    base = w.first[i] + first
                    text = w.buffer[w.start[base] : w.end[base + n + span - 2]].tobytes()
                    rows.append((number, doc_id, int(own[lo]), first, n, b" ".join(text.split())))
            if rows:
                columns = list(zip(*rows))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.binary()))], names=["row", "doc_id", "anchor", "first", "n", "words"])

    return run


def match_shard(span: int):
    """Over (anchor, doc_id, words) sorted so: which windows of each segment no earlier document holds, as bits."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        automaton, ids = SuffixAutomaton(), {}
        current, waiting = (None, None), []
        for b in batches:
            fresh = []
            for anchor, doc_id, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist()):
                if (anchor, doc_id) != current:
                    for s in waiting:
                        automaton.append(s)
                    waiting = []
                    if anchor != current[0] and automaton.words > SHARD_WORDS:
                        automaton, ids = SuffixAutomaton(), {}
                    current = (anchor, doc_id)
                string = [ids.setdefault(x, len(ids)) for x in text.split()]
                new = [k for k, size in enumerate(automaton.statistics(string)[span - 1 :]) if size < span]
                if new:
                    waiting.append(string[new[0] : new[-1] + span])
                fresh.append(sum(1 << k for k in new))
            keys = pa.array([hashlib.md5(x, usedforsecurity=False).digest() for x in b.column(2).to_pylist()], pa.binary())
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), keys, pa.array(fresh, pa.int64())], names=["anchor", "owner", "key", "fresh"])

    return run


def joined(w, lo: int, hi: int) -> bytes:
    """Words lo to hi (exclusive), joined by one space."""
    return b" ".join(w.buffer[w.start[lo] : w.end[hi - 1]].tobytes().split()) if hi > lo else b""


def erase(span: int):
    """Over (doc_id, text, starts of covered windows): the digest of all words, and what is left of them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (part for whole_batch in batches for part in slices(whole_batch)):
            w = words(b.column(1), byte_table())
            rows = []
            for i in range(b.num_rows):
                lo, hi = int(w.first[i]), int(w.first[i + 1])
                change = np.zeros(hi - lo + 1, dtype=np.int64)
                at = b.column(2)[i].values.to_numpy()
                np.add.at(change, at, 1)
                np.add.at(change, at + span, -1)
                left = np.concatenate([[False], np.cumsum(change[:-1]) == 0, [False]])
                edges = np.flatnonzero(left[1:] != left[:-1]) + lo
                kept = b" ".join(joined(w, x, y) for x, y in zip(edges[::2], edges[1::2]))
                rows.append((hashlib.sha256(joined(w, lo, hi)).digest(), int(hi - lo - left.sum()), hashlib.sha256(kept).hexdigest(), kept.decode()))
            digests, removed, hashes, texts = zip(*rows)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(digests, pa.binary()), pa.array(removed, pa.int64()), pa.array(hashes), pa.array(texts)], names=["doc_id", "digest", "removed", "kept", "kept_text"])

    return run


def collapse(docs: DataFrame, span: int, gram: int) -> tuple[DataFrame, DataFrame]:
    """(described documents with their content's owner, owners' anchors)."""
    info = stored(docs.mapInArrow(describe(span, gram), "doc_id long, n_words long, digest binary, anchors array<long>"))
    owners = info.groupBy("digest").agg(F.min("doc_id").alias("owner"))
    described = stored(info.select("doc_id", "n_words", "digest").join(owners, "digest"))
    placed = info.select("doc_id", F.xxhash64("digest").alias("content"), F.explode("anchors").alias("anchor"))
    shared = placed.groupBy("anchor").agg(F.min("content").alias("lo"), F.max("content").alias("hi")).filter("lo <> hi")
    heads = described.filter("doc_id = owner").select("doc_id").distinct()
    wanted = placed.join(shared.select("anchor"), "anchor").groupBy("doc_id").agg(F.collect_set("anchor").alias("anchors"))
    return described, wanted.join(heads, "doc_id", "left_semi")


def covered(candidates: DataFrame, span: int, gram: int) -> DataFrame:
    """(row, starts): the windows of each candidate that an earlier document holds."""
    windows = candidates.select("row", "doc_id", "text", "anchors").mapInArrow(candidate_windows(span, gram), "row long, doc_id long, starts array<int>, windows array<long>")
    windows = stored(windows)
    single = windows.select("row", "doc_id", F.explode(F.arrays_zip("starts", "windows")).alias("w")).select("row", "doc_id", "w.starts", "w.windows")
    # Stored, so that both sides of the join are plain exchanges and the rows of a hot window can be split.
    again = stored(single.groupBy("windows").agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi")).filter("lo <> hi").select("windows"))
    repeated = single.select("row", "starts", "windows").join(again, "windows").groupBy("row").agg(F.collect_list("starts").alias("starts"))
    pieces = candidates.select("row", "doc_id", "text").join(repeated, "row")
    pieces = stored(pieces.mapInArrow(segments(span, gram), "row long, doc_id long, anchor long, first int, n int, words binary"))
    distinct = pieces.groupBy("anchor", "words").agg(F.min("doc_id").alias("owner"))
    dealt = distinct.repartition("anchor").sortWithinPartitions("anchor", "owner", "words").select("anchor", "owner", "words")
    judged = dealt.mapInArrow(match_shard(span), "anchor long, owner long, key binary, fresh long")
    own = F.when(F.col("doc_id") == F.col("owner"), F.col("fresh")).otherwise(F.lit(0))
    hits = pieces.select("row", "doc_id", "anchor", "first", "n", F.unhex(F.md5("words")).alias("key")).join(judged, ["anchor", "key"])
    starts = F.filter(F.sequence(F.lit(0), F.col("n") - 1), lambda k: F.getbit(own, k) == 0)
    return hits.select("row", F.transform(starts, lambda k: k + F.col("first")).alias("starts")).groupBy("row").agg(F.flatten(F.collect_list("starts")).alias("starts"))


def repeated_spans(docs: DataFrame, span: int = SPAN, gram: int = GRAM) -> DataFrame:
    """One row per document: doc_id, n_words, n_removed, kept_sha256 and, where words went from a text that is the first
    of its content, kept_text (null: nothing is removed, or all of it)."""
    if span - gram >= 63:
        raise ValueError("a segment's windows are held in 64 bits: span - gram must be below 63")
    docs = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(LATEST)).alias("doc_id"), F.col("text").cast("string").alias("text"))
    described, wanted = collapse(docs, span, gram)
    candidates = stored(docs.join(wanted, "doc_id").withColumn("row", F.monotonically_increasing_id()))
    marked = candidates.select("row", "doc_id", "text").join(covered(candidates, span, gram), "row").select("doc_id", "text", "starts")
    cut = marked.mapInArrow(erase(span), "doc_id long, digest binary, removed long, kept string, kept_text string")
    cut = cut.groupBy("doc_id", "digest").agg(F.max_by(F.struct("removed", "kept", "kept_text"), "removed").alias("cut"))
    copies = (F.col("doc_id") != F.col("owner")) & (F.col("n_words") >= span)
    nothing = F.sha2(F.lit(""), 256)
    return described.join(cut, ["doc_id", "digest"], "left").select(
        F.nullif(F.col("doc_id"), F.lit(LATEST)).alias("doc_id"),
        "n_words",
        F.when(copies, F.col("n_words")).otherwise(F.coalesce("cut.removed", F.lit(0))).cast("long").alias("n_removed"),
        F.when(copies, nothing).otherwise(F.coalesce("cut.kept", F.lower(F.hex("digest")))).alias("kept_sha256"),
        F.when(~copies, F.col("cut.kept_text")).alias("kept_text"),
    )


def op9_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeated_spans(documents(spark, sf_dir)).drop("kept_text")


SQL = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
win AS (SELECT doc_id, i, array_to_string(list_slice(w, i, i + 49), ' ') AS k FROM (SELECT doc_id, w, unnest(generate_series(1, len(w) - 49)) AS i FROM d)),
early AS (SELECT k, min(doc_id) AS f FROM win GROUP BY k),
gone AS (SELECT DISTINCT doc_id, unnest(generate_series(i, i + 49)) AS p FROM (SELECT win.doc_id, win.i FROM win JOIN early USING (k) WHERE f < win.doc_id)),
kept AS (SELECT u.doc_id, string_agg(u.x, ' ' ORDER BY u.p) AS t, count(*) AS n FROM (SELECT doc_id, unnest(w) AS x, generate_subscripts(w, 1) AS p FROM d) u ANTI JOIN gone g ON u.doc_id = g.doc_id AND u.p = g.p GROUP BY 1)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(len(w) - coalesce(n, 0) AS BIGINT) AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
FROM d LEFT JOIN kept ON d.doc_id = kept.doc_id
"""
