"""SimHash near-duplicates, found with pivot distance tables.

A 64-bit fingerprint holds, per bit, the majority over the XXH64 values of the text's word shingles.
Documents collapse to distinct fingerprints first, so copies cost nothing afterwards.

Where candidates come from. Distances of 64-bit fingerprints to any fixed reference crowd around 32 (most
pairs of a corpus lie within 3 of each other on one coordinate), so a distance table discards pairs well but
cannot by itself deal pairs to tasks. Fingerprints are therefore dealt by agreeing bit blocks: of b blocks, two
fingerprints that differ in at most r bits agree in b - r. Each choice of b - r blocks is one key. b follows from
the number of fingerprints (a key has some bits more than their logarithm), so a bucket stays small at every
size; the pairs found are the same for every b. Inside a bucket the pivot table works: distances to all
reference fingerprints, rows ordered by the first, pairs discarded by their greatest coordinate difference,
survivors verified bit by bit. A bucket gives a spanning forest of its links, never all its pairs; a bucket above
``BUCKET`` rows is divided again by blocks of the bits that its key leaves open, so work does not grow
with the square of a hot bucket.

Defined results: null text is the empty text; a text without words has fingerprint zero; repeated
doc_ids are linked like any documents; a null doc_id is a document of its own, whose component id is that of the
smallest non-null doc_id (null if there is none); an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import chain, combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from motifloom.llm import contexts as C
from motifloom.llm.common import documents, durable, settled, stored
from motifloom.llm.graph import components
from motifloom.llm.words import Words, byte_table, mix, runs, slices, words

RADIUS, SHINGLE, PIVOTS, BUCKET = 3, 3, 24, 2048
SPARE_BITS, BROADCAST_ROWS, LATEST = 5, 1_000_000, (1 << 63) - 1
#: Near copies: contents and words of a block that a task holds.
BLOCK, BLOCK_WORDS = 1024, 1_000_000
#: Lanes are pairs of 64-bit min-hashes. Two texts of similarity s share none with probability (1 - s * s) ** LANES: 6 in ten million at 0.8. One
#: min-hash is shared by many texts that have a passage in common and nothing else, two of them by few.
LANES = 14
#: Factors without a common multiplier: multiples of one constant give min-hashes that agree or differ together.
LANE_FACTORS = mix(np.arange(1, 2 * LANES + 1, dtype=np.uint64) * np.uint64(0xBF58476D1CE4E5B9)) | np.uint64(1)
#: Words of near copies are runs of letters, digits and bytes outside ASCII.
PLAIN = byte_table(lower=True, words_only=True)
#: Reference fingerprints: successive values of a multiplicative generator.
REFERENCES = (np.arange(1, PIVOTS + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) ^ np.uint64(0xD1B54A32D192ED03)


def fingerprint(text: str | None, shingle: int = SHINGLE) -> int:
    """The fingerprint as a signed 64-bit integer."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    body, ends, at = b" ".join(words), [], -1
    for w in words:
        at += len(w) + 1
        ends.append(at)
    starts = [0, *[e + 1 for e in ends[:-1]]]
    n, digest = max(1, len(words) - shingle + 1), xxhash.xxh64_intdigest
    hashes = np.fromiter((digest(body[s:e], 42) for s, e in zip(starts, ends[min(shingle, len(words)) - 1 :])), np.uint64, n)
    ones = np.zeros(64, dtype=np.int64)
    for k in range(0, n, 100_000):
        ones += np.unpackbits(hashes[k : k + 100_000].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > n, bitorder="little").view(np.int64)[0])


def fingerprints(docs: DataFrame, shingle: int = SHINGLE) -> DataFrame:
    """(doc_id, fp) of every document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fp = np.fromiter((fingerprint(t.as_py(), shingle) for t in b.column(1)), np.int64, b.num_rows)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fp)], names=["doc_id", "fp"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string")).mapInArrow(run, "doc_id long, fp long")


def block_masks(n: int, radius: int = RADIUS, spare: int = SPARE_BITS) -> list[int]:
    """Key masks for ``n`` fingerprints: every choice of b - radius of b near-equal bit blocks."""
    b = radius + 1
    while b < 16 and 64 * (b - radius) // b < np.log2(max(n, 2)) + spare:
        b += 1
    edges = [64 * i // b for i in range(b + 1)]
    blocks = [(1 << hi) - (1 << lo) for lo, hi in zip(edges, edges[1:])]
    return [sum(c) for c in combinations(blocks, b - radius)]


def signed(mask: int) -> int:
    return mask - (1 << 64) if mask >> 63 else mask


class Forest:
    """Union-find over the rows of one bucket that remembers the links that joined two trees."""

    def __init__(self, n: int):
        self.parent, self.links = list(range(n)), []

    def find(self, x: int) -> int:
        while self.parent[x] != x:
            self.parent[x] = x = self.parent[self.parent[x]]
        return x

    def join(self, x: int, y: int) -> None:
        a, b = self.find(x), self.find(y)
        if a != b:
            self.parent[b] = a
            self.links.append((x, y))


def link_block(fps: np.ndarray, rows: np.ndarray, forest: Forest, radius: int) -> None:
    """All links among ``rows`` by the pivot distance table."""
    table = np.bitwise_count(fps[rows][:, None] ^ REFERENCES[None, :]).astype(np.int16)
    order = np.argsort(table[:, 0], kind="stable")
    rows, table = rows[order], table[order]
    last = np.searchsorted(table[:, 0], table[:, 0] + radius, side="right")
    for i in range(len(rows) - 1):
        near = np.arange(i + 1, last[i])
        if near.size:
            near = near[np.abs(table[near] - table[i]).max(axis=1) <= radius]
            for j in near[np.bitwise_count(fps[rows[near]] ^ fps[rows[i]]) <= radius]:
                forest.join(int(rows[i]), int(rows[j]))


def link_bucket(fps: np.ndarray, rows: np.ndarray, open_bits: list[int], forest: Forest, radius: int, bucket: int) -> None:
    """Links among ``rows``, whose fingerprints agree outside ``open_bits``."""
    if len(rows) <= bucket or len(open_bits) <= radius + 1:
        link_block(fps, rows, forest, radius)
        return
    b = radius + 2 if len(open_bits) >= 2 * (radius + 2) else radius + 1
    parts = np.array_split(np.array(open_bits), b)
    for chosen in combinations(range(b), b - radius):
        mask = np.uint64(sum(1 << int(bit) for c in chosen for bit in parts[c]))
        key = fps[rows] & mask
        order = np.argsort(key, kind="stable")
        cuts = np.flatnonzero(np.diff(key[order])) + 1
        rest = [int(bit) for c in range(b) if c not in chosen for bit in parts[c]]
        for group in np.split(rows[order], cuts):
            if len(group) > 1:
                link_bucket(fps, group, rest, forest, radius, bucket)


def bucket_links(radius: int, masks: list[int], bucket: int):
    """mapInArrow function over rows (mask number, key, fp) sorted by the first two: links of each bucket."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        ids = np.empty(0, np.int64)

        def links(which, fps):
            """Of whole buckets: equal neighbours in (which, key)."""
            out = []
            u = fps.view(np.uint64)
            masked = u & np.array(masks, dtype=np.uint64)[which]
            cuts = np.flatnonzero((np.diff(which) != 0) | (np.diff(masked) != 0)) + 1
            starts, ends = np.concatenate([[0], cuts]), np.concatenate([cuts, [len(u)]])
            for s, e in zip(*(x[ends - starts > 1] for x in (starts, ends))):
                own = u[s:e]
                if e - s == 2:
                    d = np.abs(np.bitwise_count(own[0] ^ REFERENCES).astype(np.int16) - np.bitwise_count(own[1] ^ REFERENCES).astype(np.int16)).max()
                    if d <= radius and int(np.bitwise_count(own[0] ^ own[1])) <= radius:
                        out.append((fps[s], fps[s + 1]))
                    continue
                forest = Forest(int(e - s))
                open_bits = [i for i in range(64) if not masks[which[s]] >> i & 1]
                link_bucket(own, np.arange(e - s), open_bits, forest, radius, bucket)
                out += [(fps[s + x], fps[s + y]) for x, y in forest.links]
            a = np.array(out, dtype=np.int64).reshape(-1, 2)
            return pa.RecordBatch.from_arrays([pa.array(a[:, 0]), pa.array(a[:, 1])], names=["a", "b"])

        for b in batches:
            which, fps = (np.concatenate([h, b.column(i).to_numpy(zero_copy_only=False)]) for i, h in enumerate(held or [ids, ids]))
            if not len(fps):
                continue
            # The last bucket may go on in the next batch.
            masked = fps.view(np.uint64) & np.array(masks, dtype=np.uint64)[which]
            tail = np.flatnonzero((which != which[-1]) | (masked != masked[-1]))
            cut = int(tail[-1]) + 1 if tail.size else 0
            held = [which[cut:], fps[cut:]]
            if cut:
                yield links(which[:cut], fps[:cut])
        if held and len(held[0]):
            yield links(*held)

    return run


def fingerprint_links(distinct: DataFrame, radius: int = RADIUS, bucket: int = BUCKET) -> DataFrame:
    """(a, b): links between distinct fingerprints (column fp) whose closure is that of all links."""
    masks = block_masks(distinct.count(), radius)
    keyed = distinct.select("fp", F.posexplode(F.array(*[F.col("fp").bitwiseAND(F.lit(signed(m))) for m in masks])).alias("which", "key"))
    dealt = keyed.repartition("which", "key").sortWithinPartitions("which", "key", "fp").select("which", "fp")
    return dealt.mapInArrow(bucket_links(radius, masks, bucket), "a long, b long").distinct()


def near_duplicates(docs: DataFrame, radius: int = RADIUS, shingle: int = SHINGLE) -> DataFrame:
    """One row per document: doc_id, fingerprint, component_id."""
    printed = durable(fingerprints(docs, shingle))
    distinct = durable(printed.groupBy("fp").agg(F.min("doc_id").alias("first")))
    rooted = components(fingerprint_links(distinct, radius))
    labelled = distinct.join(rooted, distinct["fp"] == rooted["node"], "left").select("fp", "first", F.coalesce("root", "fp").alias("root"))
    ids = labelled.groupBy("root").agg(F.min("first").alias("component_id"))
    mapped = durable(labelled.join(ids, "root").select("fp", "component_id"))
    return printed.join(mapped, "fp").select("doc_id", hex16(F.col("fp")).alias("fingerprint"), "component_id")


def contents(w: Words) -> list[int]:
    """A hash of each row's word sequence."""
    return [xxhash.xxh64_intdigest(w.hash[i:j].tobytes(), 7) for i, j in zip(w.first, w.first[1:])]


def bag_fingerprints(seeds: int):
    """Over (doc_id, text): a hash of the normalised word sequence, ``seeds`` independent SimHashes of its single words, and their number."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (part for batch in batches for part in slices(batch)):
            w = words(b.column(1), PLAIN)
            columns = [b.column(0), pa.array(np.array(contents(w), dtype=np.uint64).view(np.int64))]
            for seed in range(seeds):
                hashed = mix(w.hash ^ np.uint64(1 + seed)).view(np.uint8).reshape(-1, 8)
                fps = np.zeros((b.num_rows, 8), dtype=np.uint8)
                for row, (i, j) in enumerate(zip(w.first, w.first[1:])):
                    if j > i:
                        ones = sum(np.unpackbits(hashed[k : min(k + 100_000, j)], axis=1, bitorder="little").sum(axis=0, dtype=np.int64) for k in range(i, j, 100_000))
                        fps[row] = np.packbits(2 * ones > j - i, bitorder="little")
                columns.append(pa.array(fps.view(np.int64).ravel()))
            yield pa.RecordBatch.from_arrays([*columns, pa.array(w.count())], names=["doc_id", "content", *[f"f{k}" for k in range(seeds)], "n_words"])

    return run


def sets_of(w: Words, size: int) -> tuple[np.ndarray, np.ndarray]:
    """(shingle hashes, offsets by row): all runs of ``size`` words of each row, the whole row where it has fewer."""
    grams, n = runs(w, size), w.count()
    many = np.maximum(n - size + 1, 1)
    offset = np.concatenate([[0], np.cumsum(many)])
    out = np.empty(int(offset[-1]), np.uint64)
    inner = np.arange(len(out)) - np.repeat(offset[:-1], many)
    enough = np.repeat(n >= size, many)
    out[enough] = grams[(np.repeat(w.first[:-1], many) + inner)[enough]]
    for row in np.flatnonzero(n < size):
        out[offset[row]] = xxhash.xxh64_intdigest(w.hash[w.first[row] : w.first[row + 1]].tobytes(), 9)
    return out, offset


def sketched(seeds: int, size: int):
    """As ``bag_fingerprints``, and ``LANES`` pairs of min-hashes of the shingles of ``size`` words."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (part for batch in batches for part in slices(batch)):
            w = words(b.column(1), PLAIN)
            shingles, offset = sets_of(w, size)
            least = [np.minimum.reduceat(shingles * factor, offset[:-1]) for factor in LANE_FACTORS]
            pairs = [mix(mix(x + np.uint64(k)) ^ y) for k, (x, y) in enumerate(zip(least[::2], least[1::2]))]
            lanes = pa.ListArray.from_arrays(pa.array(np.arange(b.num_rows + 1, dtype=np.int32) * LANES), pa.array(np.stack(pairs, axis=1).ravel().view(np.int64)))
            for plain in bag_fingerprints(seeds)([b]):
                yield pa.RecordBatch.from_arrays([*plain.columns, lanes], names=[*plain.schema.names, "lanes"])

    return run


def content_texts(docs: DataFrame) -> DataFrame:
    """(content, text) of every row, content as in ``bag_fingerprints``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (part for batch in batches for part in slices(batch, 0)):
            content = np.array(contents(words(b.column(0), PLAIN)), dtype=np.uint64)
            yield pa.RecordBatch.from_arrays([pa.array(content.view(np.int64)), b.column(0)], names=["content", "text"])

    return docs.select("text").mapInArrow(run, "content long, text string")


class Overlaps:
    """Exact shingle similarities of one set against all sets of a block, by an inverted index."""

    def __init__(self, sets: list[np.ndarray]):
        size = np.array([len(s) for s in sets])
        every = np.concatenate(sets)
        known, number = np.unique(every, return_inverse=True)
        order = np.argsort(number, kind="stable")
        self.size, self.row = size, np.repeat(np.arange(len(sets)), size)[order]
        self.begin = np.concatenate([[0], np.cumsum(np.bincount(number, minlength=len(known)))])
        self.known = known

    def of(self, wanted: np.ndarray) -> np.ndarray:
        at = C.lookup(self.known, wanted)
        at = at[at < len(self.known)]
        lo, n = self.begin[at], self.begin[at + 1] - self.begin[at]
        places = np.repeat(lo - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
        shared = np.bincount(self.row[places], minlength=len(self.size))
        return shared / np.maximum(self.size + len(wanted) - shared, 1)


def alike(fps: np.ndarray, sets: list[np.ndarray], label: np.ndarray, asks: np.ndarray, answers: np.ndarray, similarity: float, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """(group label, degree) of every row: rows of a label are one group already; an asking and an answering row join theirs if
    one of their fingerprints is within ``radius`` bits and their shingle sets are ``similarity`` alike."""
    known, own = np.unique(label, return_inverse=True)
    group, degree, to = np.arange(len(known)), np.zeros(len(label), dtype=np.int64), np.flatnonzero(answers)
    if not len(to):
        return label, degree
    overlaps = Overlaps([sets[i] for i in to]) if len(to) > 8 else None
    for i in np.flatnonzero(asks):
        near = (np.bitwise_count(fps[to] ^ fps[i]) <= radius).any(axis=1) & (to != i)
        if not near.any():
            continue
        if overlaps is None:
            good = np.array([j for j in to[near] if (x := len(np.intersect1d(sets[i], sets[j], assume_unique=True))) >= similarity * (len(sets[i]) + len(sets[j]) - x)], dtype=np.int64)
        else:
            good = to[near & (overlaps.of(sets[i]) >= similarity)]
        degree[i] += len(good)
        joined = np.unique(group[own[np.append(good, i)]])
        if len(joined) > 1:
            group[np.isin(group, joined)] = joined[0]
    return known[group[own]], degree


def judged(seeds: int, size: int, similarity: float, radius: int):
    """Over rows (root, p, q, kind, content, label, fps, text) sorted by the first three: label and degree of each row of equal first three.

    kind 0 asks only, 1 answers only, 2 both. A row's set is that of its shingles of ``size`` words, or the whole text if it is shorter.
    """

    def settle(rows: list[tuple]):
        kind, content, label = (np.array(x) for x in list(zip(*rows))[:3])
        sets = [r[4] for r in rows]
        fps = np.array([r[3] for r in rows], dtype=np.int64).view(np.uint64).reshape(-1, seeds)
        found, degree = alike(fps, sets, label, kind != 1, kind != 0, similarity, radius)
        return zip(content.tolist(), label.tolist(), found.tolist(), degree.tolist())

    def batch(out: list[tuple]):
        columns = list(zip(*out)) or [[]] * 4
        return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names=["content", "label", "found", "degree"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, rows, out = None, [], []
        for b in (part for whole in batches for part in slices(whole, 7)):
            shingles, offset = sets_of(words(b.column(7), PLAIN), size)
            keys = zip(*(b.column(i).to_pylist() for i in range(3)))
            for key, kind, content, label, fps, i, j in zip(keys, *(b.column(k).to_pylist() for k in range(3, 7)), offset, offset[1:]):
                if key != last:
                    if rows:
                        out += settle(rows)
                    last, rows = key, []
                rows.append((kind, content, label, fps, np.unique(shingles[i:j])))
            if len(out) > 10_000:
                yield batch(out)
                out = []
        if rows:
            out += settle(rows)
        yield batch(out)

    return run


def lane_links(seeds: int, radius: int):
    """Over (lane, content, fps) sorted by lane: a spanning forest, per lane, of the contents within ``radius`` bits on some fingerprint."""

    def settle(content: np.ndarray, fps: np.ndarray) -> list[tuple]:
        forest, rows = Forest(len(content)), np.arange(len(content))
        for k in range(seeds):
            link_block(np.ascontiguousarray(fps[:, k]), rows, forest, radius)
        return [(int(content[x]), int(content[y])) for x, y in forest.links]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None
        for b in chain(batches, [None]):
            if b is not None and b.num_rows:
                new = (b.column(0).to_numpy(), b.column(1).to_numpy(), b.column(2).flatten().to_numpy().view(np.uint64).reshape(-1, seeds))
                held = new if held is None else tuple(np.concatenate(x) for x in zip(held, new))
            if held is None:
                continue
            lane, content, fps = held
            edges = [0, *(np.flatnonzero(np.diff(lane)) + 1).tolist(), *([len(lane)] if b is None else [])]  # the last lane may go on
            out = [link for s, e in zip(edges, edges[1:]) if e - s > 1 for link in settle(content[s:e], fps[s:e])]
            held = tuple(x[edges[-1] :] for x in held)
            a = np.array(out, dtype=np.int64).reshape(-1, 2)
            yield pa.RecordBatch.from_arrays([pa.array(a[:, 0]), pa.array(a[:, 1])], names=["a", "b"])

    return run


def candidate_links(heads: DataFrame, seeds: int, radius: int, most: int = BUCKET) -> DataFrame:
    """(a, b): links whose closure holds every pair of contents that share a lane and are within ``radius`` bits on a fingerprint.

    A lane shared by up to ``most`` contents is settled in one task, with the pivot table of each fingerprint. One shared by more (a passage
    of a large part of the corpus) is divided by the fingerprints' bit blocks; contents that share it and a block key are linked
    through the smallest of them, which is a map-side combined minimum however many they are.
    """
    fps = F.array(*[f"f{k}" for k in range(seeds)])
    each = stored(heads.select(F.explode("lanes").alias("lane"), "content", fps.alias("fps")))
    sizes = stored(each.groupBy("lane").agg(F.count(F.lit(1)).alias("n")).filter("n > 1"))
    rows = each.join(small(sizes)(sizes), "lane")
    cold = rows.filter(F.col("n") <= most).select("lane", "content", "fps").repartition("lane").sortWithinPartitions("lane")
    links = cold.mapInArrow(lane_links(seeds, radius), "a long, b long").distinct()
    if sizes.filter(F.col("n") > most).isEmpty():
        return links
    masks = block_masks(heads.count(), radius)
    keys = F.array(*[F.xxhash64("lane", F.lit(k), F.lit(i), F.col("fps")[k].bitwiseAND(F.lit(signed(m)))) for k in range(seeds) for i, m in enumerate(masks)])
    hot = durable(rows.filter(F.col("n") > most).select(F.explode(keys).alias("key"), "content"))
    least = durable(hot.groupBy("key").agg(F.min("content").alias("least"), F.max("content").alias("most")).filter("least <> most").select("key", "least"))
    return links.unionAll(hot.join(least, "key").filter("content <> least").select(F.col("least").alias("a"), F.col("content").alias("b")))


def small(df: DataFrame):
    """A hint for a join with ``df``: broadcast it if it is below a size that was counted."""
    return F.broadcast if df.count() <= BROADCAST_ROWS else lambda x: x


def judge(rows: DataFrame, seeds: int, size: int, similarity: float, radius: int) -> DataFrame:
    """(content, label, found, degree) of ``rows`` as ``judged`` takes them."""
    dealt = rows.repartition("root", "p", "q").sortWithinPartitions("root", "p", "q").select("root", "p", "q", "kind", "content", "label", "fps", "text")
    return stored(dealt.mapInArrow(judged(seeds, size, similarity, radius), "content long, label long, found long, degree long"))


def verified_links(pairs: DataFrame, heads: DataFrame, docs: DataFrame, size: int, similarity: float, seeds: int, radius: int, block: int) -> DataFrame:
    """(a, b): links whose closure is that of all similar pairs of contents with a fingerprint within ``radius`` bits.

    Candidates are the components of ``pairs``. One of up to ``block`` contents is settled in one task, whole texts in hand, so a text travels
    once. A larger one is cut into blocks, in three passes: each block by itself; the best linked content of every group found so far
    against all blocks; then everything outside the component's largest group against all blocks, so that no pair of different groups
    is left untested.
    """
    rooted = components(pairs)
    rooted = rooted.join(heads, rooted["node"] == heads["content"]).select("root", "content", "head", "n_words", F.array(*[f"f{k}" for k in range(seeds)]).alias("fps"))
    rooted = stored(rooted)
    parts = F.greatest(F.ceil(F.count(F.lit(1)) / block), F.ceil(F.sum("n_words") / BLOCK_WORDS)).cast("int")
    sizes = stored(rooted.groupBy("root").agg(parts.alias("parts")))
    dealt = rooted.join(small(sizes)(sizes), "root").withColumn("p", F.pmod(F.xxhash64("content"), "parts").cast("int"))
    ids = rooted.select(F.col("head").alias("id")).distinct()
    some = docs.join(small(ids)(ids), docs["doc_id"].eqNullSafe(F.col("id")), "left_semi")
    wanted = rooted.select("content")
    texts = content_texts(some).join(small(wanted)(wanted), "content", "left_semi").dropDuplicates(["content"])
    members = dealt.join(texts, "content").select("root", "parts", "p", "content", "fps", "text")
    large = sizes.filter("parts > 1")
    if large.isEmpty():
        first = judge(members.withColumns({"q": F.lit(0), "kind": F.lit(2), "label": F.col("content")}), seeds, size, similarity, radius)
        return first.filter("found <> content").select(F.col("found").alias("a"), F.col("content").alias("b"))
    members = stored(members)
    first = judge(members.withColumns({"q": F.lit(0), "kind": F.lit(2), "label": F.col("content")}), seeds, size, similarity, radius)
    links = first.filter("found <> content").select(F.col("found").alias("a"), F.col("content").alias("b"))
    held = members.join(first.select("content", F.col("found").alias("label"), "degree"), "content").filter("parts > 1")
    held = stored(held)
    best = held.groupBy("root", "label").agg(F.max_by("content", F.struct("degree", "content")).alias("content"), F.count(F.lit(1)).alias("n"))
    links = durable(links.unionAll(across(held, best.filter("n > 1").select("root", "content"), seeds, size, similarity, radius, block)))
    merged = components(links)
    held = stored(relabelled(held, merged))
    weight = held.groupBy("root", "label").agg(F.count(F.lit(1)).alias("n")).groupBy("root").agg(F.max_by("label", F.struct("n", "label")).alias("main"))
    rest = held.join(small(weight)(weight), "root").filter("label <> main").select("root", "content")
    return links.unionAll(across(held, rest, seeds, size, similarity, radius, block))


def relabelled(held: DataFrame, merged: DataFrame) -> DataFrame:
    """``held`` with each content's group in ``merged`` as its label."""
    groups = merged.select(F.col("node").alias("content"), F.col("root").alias("group"))
    return held.join(groups, "content", "left").withColumn("label", F.coalesce("group", "content")).drop("group")


def across(held: DataFrame, asking: DataFrame, seeds: int, size: int, similarity: float, radius: int, block: int) -> DataFrame:
    """Links between the labels of ``asking`` contents and of all contents of the same root."""
    asking = stored(asking)
    counts = stored(asking.groupBy("root").agg(F.ceil(F.count(F.lit(1)) / block).cast("int").alias("asked")))
    rows = held.join(small(counts)(counts), "root")
    hint = small(asking)
    asks = rows.join(hint(asking.select("content")), "content", "left_semi").withColumn("q", F.pmod(F.xxhash64(F.lit(5), "content"), "asked").cast("int"))
    asks = asks.withColumn("p", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).withColumn("kind", F.lit(0))
    answers = rows.withColumn("q", F.explode(F.sequence(F.lit(0), F.col("asked") - 1))).withColumn("kind", F.lit(1))
    found = judge(asks.select("root", "p", "q", "kind", "content", "label", "fps", "text").unionByName(answers.select("root", "p", "q", "kind", "content", "label", "fps", "text")), seeds, size, similarity, radius)
    return found.filter("found <> label").select(F.col("found").alias("a"), F.col("label").alias("b")).distinct()


def similar_documents(docs: DataFrame, size: int = 5, similarity: float = 0.8, seeds: int = 3, radius: int = RADIUS, block: int = BLOCK) -> DataFrame:
    """doc_id and component_id, where a link is a shingle similarity (Jaccard, ``size`` words) of at least ``similarity``."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return similar_rows(docs, size, similarity, seeds, radius, block).select("doc_id", "component_id")


def similar_rows(docs: DataFrame, size: int, similarity: float, seeds: int = 3, radius: int = RADIUS, block: int = BLOCK) -> DataFrame:
    """doc_id, content, root and component_id of each row: root is the component's own key, component_id its smallest doc_id.

    A 64-bit fingerprint of long shingles flips far more than three bits at that similarity, so candidates come from ``seeds``
    independent fingerprints of single words (lower case, letters and digits), searched with the pivot tables among texts that share one of
    ``LANES`` pairs of min-hashes of their shingles (long texts of one language come within three bits of one another and have none in common); every
    candidate pair is decided on its full sets of shingles. Equal word sequences collapse first; ``content``, the hash of the word
    sequence, stands for them, so that null and repeated doc_ids mix nothing up.
    """
    names = [f"f{k}" for k in range(seeds)]
    kind = docs.schema["doc_id"].dataType.simpleString()
    printed = stored(docs.mapInArrow(sketched(seeds, size), f"doc_id {kind}, content long, " + ", ".join(f"{n} long" for n in names) + ", n_words long, lanes array<long>"))
    heads = stored(printed.groupBy("content").agg(F.min("doc_id").alias("head"), *[F.min(n).alias(n) for n in [*names, "n_words", "lanes"]]))
    pairs = candidate_links(heads, seeds, radius)
    links = verified_links(pairs, heads, docs, size, similarity, seeds, radius, block)
    rooted = components(links)
    mapped = heads.join(rooted, heads["content"] == rooted["node"], "left").select("content", "head", F.coalesce("root", "content").alias("root"))
    mapped = durable(mapped)
    ids = mapped.groupBy("root").agg(F.min("head").alias("component_id"))
    return printed.select("doc_id", "content").join(mapped.select("content", "root").join(ids, "root"), "content")


def keep_one(docs: DataFrame, size: int = 5, similarity: float = 0.8, seeds: int = 3) -> DataFrame:
    """``docs`` with one row of each component of similar documents, that of the smallest doc_id (null last); all columns stay.

    A row is known by its doc_id and the hash of its text, so rows that share a null or repeated doc_id are decided each on its own text.
    """
    keys = {"row_id": F.coalesce(F.col("doc_id").cast("long"), F.lit(LATEST)), "row_null": F.col("doc_id").isNull(), "row_text": F.xxhash64(F.col("text").cast("string"))}
    own = docs.select(F.struct(*[c.alias(n) for n, c in keys.items()]).alias("doc_id"), F.col("text").cast("string").alias("text"))
    first = F.min(F.struct("doc_id.row_null", "doc_id.row_id", "doc_id.row_text")).alias("k")
    kept = settled(lambda: similar_rows(own, size, similarity, seeds).groupBy("root").agg(first).select("k.*"))
    mine = docs.withColumns({n: c for n, c in keys.items()}).join(kept, list(keys), "left_semi")
    # Rows of one key have the same id and text.
    order = Window.partitionBy(*keys).orderBy("row_id")
    return mine.withColumn("kept_row", F.row_number().over(order)).filter("kept_row = 1").select(*docs.columns)


def hex16(fp: Column) -> Column:
    return F.lower(F.lpad(F.hex(fp), 16, "0"))


def op7_simhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(documents(spark, sf_dir))
