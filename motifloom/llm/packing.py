"""Sum-of-squares online packing of tokenised documents into fixed-length training sequences.

Each task packs the documents of its input partition as they arrive, without a shuffle. A document longer
than a sequence fills whole sequences first; what remains is placed into the open fill level for which the sum
of squared level counts after the placement is least (ties: the fullest level), with the counts held in a
level array. When the input ends, or when ``MAX_OPEN`` windows are open, the windows still open are closed: the least
full ones are taken apart to fill the gaps of the others, and the last remainder is cut into sequences whose lengths
are powers of two, which need no padding. So every id is in exactly one piece, nothing is padded, and a window keeps
what was placed into it unless it is one of the few that are taken apart.

Recovery: a lost task is packed again from the same input split in the same order, which gives the same
pieces and sequence ids (partition number in the upper bits).

Defined results: null text counts as empty, and an empty document is one piece that holds the end id;
repeated doc_ids are packed as separate documents; an empty table gives no rows; other input columns
are ignored.
"""

from __future__ import annotations

import zlib
from collections import deque
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession

from motifloom.llm.common import documents
from motifloom.llm.tokens import TextEncoder

LENGTH, END, MAX_OPEN = 2048, 1, 4096
SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


class Packer:
    """Level array and open windows of one task. Pieces are (doc_id, start, ids bytes, doc_tokens)."""

    def __init__(self, length: int = LENGTH, max_open: int = MAX_OPEN):
        self.length, self.max_open = length, max_open
        self.count = np.zeros(length + 1, dtype=np.int64)
        self.open: dict[int, list[list[tuple]]] = {}
        self.n_open = self.cut_tokens = 0

    def level_for(self, size: int) -> int:
        """The level that a piece of ``size`` goes to; 0 opens a window."""
        size_cap, count = self.length - size, self.count
        best, level = 2 * count[size] + 1, 0
        if size_cap:
            here = count[1 : size_cap + 1]
            change = 2 * (count[1 + size : self.length + 1] - here) + 2
            change[-1] -= 1  # a window that becomes full leaves the array
            change[here == 0] = np.iinfo(np.int64).max
            top = len(change) - 1 - int(np.argmin(change[::-1]))
            if change[top] <= best:
                level = top + 1
        return level

    def add(self, doc_id, ids: bytes) -> Iterator[list[tuple]]:
        """Takes one document; yields the sequences that became full."""
        n, full = len(ids) // 4, self.length
        start = 0
        while n - start >= full:
            yield [(doc_id, start, ids[4 * start : 4 * (start + full)], n)]
            start += full
        if n == start:
            return
        piece, size = (doc_id, start, ids[4 * start :], n), n - start
        level = self.level_for(size)
        if level:
            window = self.open[level].pop()
            self.count[level] -= 1
            window.append(piece)
        else:
            window = [piece]
            self.n_open += 1
        if level + size == full:
            self.n_open -= 1
            yield window
        else:
            self.count[level + size] += 1
            self.open.setdefault(level + size, []).append(window)
            if self.n_open > self.max_open:
                yield from self.flush()

    def flush(self) -> Iterator[list[tuple]]:
        """Closes all windows without padding: the least full ones are taken apart, and their ids fill up the others, fullest first.

        What is left of them is less than two sequences; it is laid end to end and cut into a full sequence and powers of two.
        """
        windows = [(level, w) for level in sorted(self.open) for w in self.open[level]]
        self.open, self.n_open = {}, 0
        self.count[:] = 0
        spare: deque[tuple] = deque()
        first, last, n_spare = 0, len(windows) - 1, 0
        while first <= last:
            level, window = windows[last]
            while n_spare < self.length - level and first < last:
                n_spare += windows[first][0]
                self.cut_tokens += windows[first][0]
                spare.extend(windows[first][1])
                first += 1
            if n_spare < self.length - level:
                break
            yield window + self._take(spare, self.length - level)
            n_spare -= self.length - level
            last -= 1
        if first <= last:
            n_spare += windows[last][0]
            spare.extendleft(reversed(windows[last][1]))
        while n_spare:
            size = self.length if n_spare >= self.length else 1 << (n_spare.bit_length() - 1)
            yield self._take(spare, size)
            n_spare -= size

    @staticmethod
    def _take(spare: deque[tuple], size: int) -> list[tuple]:
        """The first ``size`` ids of the ``spare`` pieces, the last piece cut where needed."""
        out = []
        while size:
            doc_id, start, ids, n = spare.popleft()
            here = min(size, len(ids) // 4)
            out.append((doc_id, start, ids[: 4 * here], n))
            if 4 * here < len(ids):
                spare.appendleft((doc_id, start + here, ids[4 * here :], n))
            size -= here
        return out


def pack(docs: DataFrame, length: int = LENGTH, end_id: int = END, tokenizer_path: str | None = None, with_ids: bool = False) -> DataFrame:
    """One row per piece; ``with_ids`` adds the piece's ids as an array."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, packer, end = TextEncoder(tokenizer_path), Packer(length), int(end_id).to_bytes(4, "little")
        base, number, rows = TaskContext.get().partitionId() << 40, 0, []

        def emit(sequence):
            nonlocal number
            offset = 0
            for doc_id, start, ids, n in sequence:
                size = len(ids) // 4
                row = (doc_id, start, size, zlib.crc32(ids), n, base + number, offset)
                rows.append(row + (np.frombuffer(ids, "<u4").astype(np.int32),) if with_ids else row)
                offset += size
            number += 1

        def batch():
            columns = [list(c) for c in zip(*rows)]
            rows.clear()
            return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns[:7]] + [pa.array(c, pa.list_(pa.int32())) for c in columns[7:]], names=names)

        names = [x.split()[0] for x in SCHEMA.split(", ")] + ["ids"] * with_ids
        for b in batches:
            for doc_id, text in zip(b.column(0).to_pylist(), b.column(1)):
                for sequence in packer.add(doc_id, encoder.encode(text.as_py() or "") + end):
                    emit(sequence)
                if len(rows) >= 5000:
                    yield batch()
        for sequence in packer.flush():
            emit(sequence)
        if rows:
            yield batch()

    return docs.select("doc_id", "text").mapInArrow(run, SCHEMA + (", ids array<int>" if with_ids else ""))


def op2_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(documents(spark, sf_dir))
