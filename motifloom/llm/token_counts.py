"""Token counts of documents under edits, with a segment tree of pre-tokens per document.

A byte-level BPE never merges across pre-tokens, so a text's count is the sum of its pre-tokens' counts; a special token is a pre-token of
its own. A document's pre-tokens lie in leaves of bounded size; the segment tree above the leaves holds sums of characters and of
tokens. An edit finds its leaf by descent, takes the touched pre-tokens and those before them whose end may depend on them (one
character ahead, or the length of a special token), splits that region anew until a boundary coincides with an old one behind
the edit, encodes only the pre-tokens of that region and joins its leaves with the untouched subtrees on both sides, so that only
sums on the paths to them change. The tree stays balanced under any edits; it is never rebuilt.

Defined results: null text is empty; edits are applied in order, each to the text that the ones before it left, with positions in code
points, cut to the text's bounds (a start beyond the end appends); null edits and null replacements count as empty; an empty table gives
no rows; repeated rows give a row each; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from motifloom.llm.common import documents
from motifloom.llm.tokens import PATTERN, TextEncoder

LEAF, CACHE = 64, 300_000
SPLIT = regex.compile(PATTERN)


def special_tokens(encoder: TextEncoder) -> tuple[regex.Pattern | None, int]:
    """(pattern of the special tokens, how many characters behind its end a pre-token depends on)."""
    names = sorted(encoder.special, key=lambda x: (-len(x), x))
    return (regex.compile("|".join(map(regex.escape, names))) if names else None), max(map(len, names), default=0) + 2


def split(text: str, special: tuple[regex.Pattern | None, int]) -> list[str]:
    """Pre-tokens of ``text``: special tokens, and between them the pattern's pieces."""
    if special[0] is None or not (marks := list(special[0].finditer(text))):
        return SPLIT.findall(text)
    out, at = [], 0
    for m in marks:
        out += [*SPLIT.findall(text, at, m.start()), m[0]]
        at = m.end()
    return out + SPLIT.findall(text, at)


class Counts(dict):
    """Token counts of pre-tokens; emptied when full."""

    def __init__(self, encoder: TextEncoder, entries: int = CACHE):
        super().__init__()
        self.encoder, self.entries, self.encoded = encoder, entries, 0

    def __missing__(self, piece: str) -> int:
        if len(self) >= self.entries:
            self.clear()
        self.encoded += 1
        n = self[piece] = len(self.encoder.encode(piece)) // 4
        return n


class Leaf:
    """Some neighbouring pre-tokens."""

    __slots__ = ("pieces", "count", "chars", "tokens")
    height = 0

    def __init__(self, pieces: list[str], counts: Counts):
        self.pieces, self.count, self.chars = pieces, len(pieces), sum(map(len, pieces))
        self.tokens = sum(map(counts.__getitem__, pieces))


class Inner:
    """Two subtrees and their sums."""

    __slots__ = ("left", "right", "height", "count", "chars", "tokens")

    def __init__(self, left, right):
        self.left, self.right, self.height = left, right, 1 + max(left.height, right.height)
        self.count, self.chars, self.tokens = left.count + right.count, left.chars + right.chars, left.tokens + right.tokens


def balanced(left, right):
    """One tree of two neighbouring ones whose heights differ by two at most."""
    if left.height > right.height + 1:
        a, b = left.left, left.right
        return Inner(a, Inner(b, right)) if a.height >= b.height else Inner(Inner(a, b.left), Inner(b.right, right))
    if right.height > left.height + 1:
        a, b = right.left, right.right
        return Inner(Inner(left, a), b) if b.height >= a.height else Inner(Inner(left, a.left), Inner(a.right, b))
    return Inner(left, right)


def joined(left, right):
    """One tree of two neighbouring ones of any heights; only nodes on one edge are made anew."""
    if left is None or right is None:
        return left if right is None else right
    if left.height > right.height + 1:
        return balanced(left.left, joined(left.right, right))
    if right.height > left.height + 1:
        return balanced(joined(left, right.left), right.right)
    return Inner(left, right)


def cut(tree, k: int):
    """(tree of the leaves before, the leaf that holds pre-token ``k``, its offset there, tree of the leaves behind)."""
    if isinstance(tree, Leaf):
        return None, tree, k, None
    if k < tree.left.count:
        before, leaf, at, behind = cut(tree.left, k)
        return before, leaf, at, joined(behind, tree.right)
    before, leaf, at, behind = cut(tree.right, k - tree.left.count)
    return joined(tree.left, before), leaf, at, behind


class TokenTree:
    """Pre-tokens of one text in leaves, sums of characters, tokens and pre-tokens above them; heights of brothers differ by one at most."""

    def __init__(self, text: str, counts: Counts):
        self.counts, self.touched = counts, 0
        self.special = special_tokens(counts.encoder)
        self.root = self._tree(split(text, self.special))

    def _tree(self, pieces: list[str]):
        level = [Leaf(pieces[i : i + LEAF], self.counts) for i in range(0, len(pieces), LEAF)]
        while len(level) > 1:
            odd = [level.pop()] if len(level) % 2 else []
            level = [Inner(a, b) for a, b in zip(level[::2], level[1::2])]
            if odd:
                level.append(joined(level.pop(), odd[0]))
        return level[0] if level else None

    @property
    def n_tokens(self) -> int:
        return self.root.tokens if self.root else 0

    @property
    def n_chars(self) -> int:
        return self.root.chars if self.root else 0

    @property
    def n_pieces(self) -> int:
        return self.root.count if self.root else 0

    @property
    def leaves(self) -> list[list[str]]:
        return [leaf.pieces for leaf in self._leaves(0)] if self.root else []

    def text(self) -> str:
        return "".join(p for leaf in self.leaves for p in leaf)

    def _locate(self, at: int) -> tuple[int, int]:
        """(number, begin) of the pre-token that holds character ``at``; the last one at the end."""
        tree, number, begin = self.root, 0, 0
        while isinstance(tree, Inner):
            if at >= begin + tree.left.chars:
                number, begin, tree = number + tree.left.count, begin + tree.left.chars, tree.right
            else:
                tree = tree.left
        for k, piece in enumerate(tree.pieces):
            if at < begin + len(piece) or k == tree.count - 1:
                return number + k, begin
            begin += len(piece)
        raise IndexError(at)

    def _leaves(self, k: int):
        """The leaves from that of pre-token ``k`` on."""
        stack, tree = [], self.root
        while isinstance(tree, Inner):
            if k < tree.left.count:
                stack.append(tree.right)
                tree = tree.left
            else:
                k, tree = k - tree.left.count, tree.right
        yield tree
        while stack:
            tree = stack.pop()
            while isinstance(tree, Inner):
                stack.append(tree.right)
                tree = tree.left
            yield tree

    def _pieces(self, k: int) -> Iterator[str]:
        """Pre-tokens from number ``k`` on."""
        if k >= self.n_pieces:
            return
        leaves, before = self._leaves(k), k - self._offset(k)
        first = next(leaves)
        yield from first.pieces[k - before :]
        for leaf in leaves:
            yield from leaf.pieces

    def _offset(self, k: int) -> int:
        tree = self.root
        while isinstance(tree, Inner):
            if k < tree.left.count:
                tree = tree.left
            else:
                k, tree = k - tree.left.count, tree.right
        return k

    def edit(self, start: int, stop: int, put: str) -> None:
        """Replaces the characters from ``start`` to ``stop`` (exclusive) by ``put``."""
        start = max(0, min(start, self.n_chars))
        stop = max(start, min(stop, self.n_chars))
        special, reach = self.special
        first, begin = self._locate(max(0, start - 1)) if self.root else (0, 0)
        if first:  # a pre-token depends on what follows it within reach
            first, begin = self._locate(max(0, min(begin - 1, start - reach)))
        # The region's old text, a piece at a time: what is behind the edit is read only as far as needed.
        behind = self._pieces(first)
        old, read, boundaries = 0, begin, {}
        parts = []
        for piece in behind:
            parts.append(piece)
            old, read = old + 1, read + len(piece)
            if read >= stop:
                boundaries[read] = old
                break
        text = "".join(parts)
        text = text[: start - begin] + put + text[stop - begin :]
        shift, edge = len(put) - (stop - start), start + len(put)
        fresh, at, ended, used = [], 0, False, None
        marked = special.search(text) if special else None
        while used is None:
            place = begin + at
            if place >= edge and place - shift in boundaries:
                used = boundaries[place - shift]
                break
            if marked and marked.start() < at:
                marked = special.search(text, at)
            if marked and marked.start() == at:
                fresh.append(marked[0])
                at = marked.end()
                continue
            found = SPLIT.match(text, at, marked.start() if marked else len(text)) if at < len(text) else None
            # Without a special token in sight, a match is final only if none can begin at its end.
            if marked is None and not ended and (found is None or found.end() + reach > len(text)):
                size = 0
                while size <= len(text) // 2 + reach:  # ever longer steps: the text is joined anew each time
                    more = next(behind, None)
                    if more is None:
                        ended = True
                        break
                    parts.append(more)
                    old, read, size = old + 1, read + len(more), size + len(more)
                    boundaries[read] = old
                    text += more
                    if size >= reach and len(text) < 4096:
                        break
                marked = special.search(text, at) if special else None
                continue
            if found is None:
                used = old
                break
            fresh.append(found[0])
            at = found.end()
        self.touched += len(fresh)
        self._replace(first, used, fresh)

    def _replace(self, first: int, used: int, fresh: list[str]) -> None:
        """Puts ``fresh`` in the place of ``used`` pre-tokens from number ``first`` on; leaves outside keep their nodes."""
        if self.root is None:
            self.root = self._tree(fresh)
            return
        if first >= self.n_pieces:
            self.root = joined(self.root, self._tree(fresh))
            return
        before, leaf, at, behind = cut(self.root, first)
        kept, rest, gone = leaf.pieces[:at], leaf.pieces[at + used :], used - (leaf.count - at)
        if gone > 0:
            if gone < (behind.count if behind else 0):
                _, leaf, at, behind = cut(behind, gone)
                rest = leaf.pieces[at:]
            else:
                rest, behind = [], None
        self.root = joined(joined(before, self._tree(kept + fresh + rest)), behind)


def count_edited(docs: DataFrame, tokenizer_path: str | None = None) -> DataFrame:
    """Token counts of ``docs`` (doc_id, text, edits: array of start, stop, put) before and after the edits."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = Counts(TextEncoder(tokenizer_path))
        for b in batches:
            rows = []
            for text, edits in zip(b.column(1), b.column(2)):
                tree = TokenTree(text.as_py() or "", counts)
                before, pieces = tree.n_tokens, tree.n_pieces
                edits = [e for e in edits.as_py() or [] if e is not None]
                for e in edits:
                    tree.edit(e["start"] or 0, e["stop"] or 0, e["put"] or "")
                rows.append((before, tree.n_tokens, tree.n_chars, pieces, tree.touched, len(edits)))
            columns = list(zip(*rows)) or [[]] * 6
            yield pa.RecordBatch.from_arrays([b.column(0), *[pa.array(c, pa.int64()) for c in columns]], names=names)

    names = ["doc_id", "tokens_before", "tokens_after", "chars_after", "pre_tokens", "split_again", "edits"]
    kind = docs.schema["doc_id"].dataType.simpleString()
    shaped = docs.select("doc_id", "text", F.col("edits").cast("array<struct<start:int,stop:int,put:string>>"))
    return shaped.mapInArrow(run, f"doc_id {kind}, " + ", ".join(f"{n} long" for n in names[1:]))


def usual_edits(docs: DataFrame) -> DataFrame:
    """Four edits a document that a curation job makes: a header, a cut, a masked word, a trailer."""
    n = F.char_length(F.coalesce("text", F.lit("")))
    third = F.floor(n / 3).cast("int")
    lang, source = F.coalesce("lang", F.lit("")), F.coalesce("source", F.lit(""))
    edits = [(F.lit(0), F.lit(0), F.concat(lang, F.lit(": "))), (third, third + 40, F.lit("")), (2 * third, 2 * third + 8, F.lit("[masked]")), (F.lit(2**31 - 1), F.lit(2**31 - 1), F.concat(F.lit("\nSource: "), source))]
    return docs.withColumn("edits", F.array(*[F.struct(a.cast("int").alias("start"), z.cast("int").alias("stop"), p.alias("put")) for a, z, p in edits]))


def op4_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_edited(usual_edits(documents(spark, sf_dir, "doc_id", "text", "lang", "source")))
