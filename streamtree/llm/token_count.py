"""Token counts by byte-pair merging on a heap and a linked list.

A piece's symbols form a doubly linked list, and its adjacent pairs that have a rank stand on a heap. The pair of
lowest rank, the leftmost of equals, is popped again and again; if both ends are still what they were when it was
pushed, the right symbol is linked out and the new neighbours are pushed. The number of tokens is the number of first
symbols less the merges; no ids are made.

Pieces recur, so counts are kept by chunk (a run between blanks) in a bounded table of those met last; what it has
forgotten only costs time. Null texts count as empty ones and have no tokens.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from heapq import heapify, heappop, heappush

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .wordpieces import Recent, Splitter, Vocabulary, byte_letters

KEPT = 1_000_000


class MergeCounter:
    def __init__(self, vocabulary: Vocabulary):
        self.letters, self.ending, self.special = byte_letters(), vocabulary.ending, vocabulary.special
        number: dict[str, int] = {}
        for s in (*vocabulary.ids,):
            number.setdefault(s, len(number))
        self.number = number
        width = self.width = len(number) + 1
        self.rank = {number[a] * width + number[b]: (r, number[a + b]) for r, (a, b) in enumerate(vocabulary.merges)}

    def piece(self, piece: str) -> int:
        letters = [self.letters[b] for b in piece.encode()]
        letters[-1] += self.ending
        symbols: list[int] = [self.number[s] for s in letters if s in self.number]
        n, merges = len(symbols), 0
        if n < 2:
            return n
        rank, width = self.rank, self.width
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        heap = []
        for i in range(n - 1):
            found = rank.get(symbols[i] * width + symbols[i + 1])
            if found:
                heap.append((found[0], i, symbols[i], symbols[i + 1], found[1]))
        heapify(heap)
        while heap:
            _, i, a, b, new = heappop(heap)
            if symbols[i] != a:
                continue
            j = after[i]
            if j >= n or symbols[j] != b:
                continue
            merges += 1
            symbols[i], symbols[j] = new, -1
            after[i] = k = after[j]
            if k < n:
                before[k] = i
                found = rank.get(new * width + symbols[k])
                if found:
                    heappush(heap, (found[0], i, new, symbols[k], found[1]))
            h = before[i]
            if h >= 0:
                found = rank.get(symbols[h] * width + new)
                if found:
                    heappush(heap, (found[0], h, symbols[h], new, found[1]))
        return n - merges


class _Counts(Recent):
    def __init__(self, counter: MergeCounter):
        super().__init__(KEPT)
        self.counter = counter

    def make(self, chunk: str) -> int:
        pieces = Splitter.pieces(chunk)
        return self.counter.piece(chunk) if pieces == [chunk] else sum([self[p] for p in pieces])


def count_tokens(text: str, counts: _Counts, splitter: Splitter) -> int:
    return sum(1 if special else sum(map(counts.__getitem__, splitter.chunks(part))) for part, special in splitter.parts(text))


_ready: dict[str, _Counts] = {}


def with_token_counts(docs: DataFrame, path: str, limit: int = 2048) -> DataFrame:
    """``docs`` with ``n_bytes`` (UTF-8), ``n_tokens`` and ``over_limit``; such columns are replaced. ``path``: the vocabulary file, read on the driver."""
    shared = docs.sparkSession.sparkContext.broadcast(Vocabulary.read(path))
    out = docs.drop("n_bytes", "n_tokens", "over_limit").withColumn("n_tokens", F.lit(0).cast("long"))
    text_at, key = out.columns.index("text"), uuid.uuid4().hex

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if key not in _ready:
            _ready.clear()
            _ready[key] = _Counts(MergeCounter(shared.value))
        counts = _ready[key]
        splitter = Splitter(counts.counter.special)
        for batch in batches:
            column = batch.column(text_at)
            found = [count_tokens(str(column[i].as_py() or ""), counts, splitter) for i in range(batch.num_rows)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(found, pa.int64())], schema=batch.schema)

    counted = out.mapInArrow(run, out.schema)
    return counted.withColumns({"n_bytes": F.coalesce(F.octet_length(F.col("text").cast("string")), F.lit(0)).cast("long"), "over_limit": F.col("n_tokens") > limit})
