"""Benchmark decontamination: a prefix-filtered set join between benchmark windows and documents.

A window is ``window`` consecutive item words (a shorter item is one window). A document contains a window if all of
the window's shingles occur in it in their order, so the containment asked for is 1, and of a window's shingles
ordered by rarity a prefix of one is necessary. The join has four steps:

1. occurrences of the benchmark's shingles are counted over all documents;
2. each window is indexed under its rarest shingle alone, with that shingle's place in the window;
3. document shingles probe the index; a hit gives the only possible start of the window, which must lie within the
   document (positional bound) with all its words (length bound);
4. the words at that place are compared with the window's, byte for byte.

The index goes to the executors in slices of at most ``slice_windows`` windows, each broadcast alone. Between slices the documents and what was found in
them are written to the shared folder, so a task holds one slice whatever the size of the benchmark; a benchmark of one slice costs no such table and no
shuffle of documents. The driver makes one slice's index at a time.

Words: ``A-Z`` lower-cased, then runs of digits, ``a-z`` and characters beyond ASCII. Null or empty texts have no
words. Null item ids are named by the empty string. Repeated rows are judged one by one. An empty benchmark hits
nothing.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.store import Scratch
from .blocks import Block, blocks, run_hashes, span_hashes, word_spans

#: Fixed value: the bytes of words, after A-Z are lower-cased.
IS_WORD = np.array([48 <= b <= 57 or 97 <= b <= 122 or b >= 128 for b in range(256)])
LOWER = np.array([b + 32 if 65 <= b <= 90 else b for b in range(256)], np.uint8)
LOWER_BYTES = LOWER.tobytes()
SHINGLE = 3
HIT = T.StructType([T.StructField("start", T.IntegerType()), T.StructField("length", T.IntegerType()), T.StructField("items", T.ArrayType(T.StringType()))])


def _lowered(block: Block) -> Block:
    return Block(block.lo, block.hi, LOWER[block.data], block.offsets)


def words_of(text: str | None) -> list[bytes]:
    """Words of one text."""
    raw = np.frombuffer((text or "").encode(), np.uint8)
    starts, ends, _ = word_spans(block := _lowered(Block(0, 1, raw, np.array([0, len(raw)]))), IS_WORD)
    return [block.data[a:b].tobytes() for a, b in zip(starts, ends, strict=True)]


def windows_of(text: str | None, window: int) -> list[bytes]:
    """Distinct windows of an item, each as its words joined by spaces."""
    words = words_of(text)
    if not words:
        return []
    return list(dict.fromkeys(b" ".join(words[i : i + window]) for i in range(max(1, len(words) - window + 1))))


def item_windows(items: DataFrame, window: int) -> DataFrame:
    """(words, item): each distinct window of each item."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [(w.decode(), i or "") for i, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) for w in windows_of(t, window)]
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], pa.string()) for k in (0, 1)], ["words", "item"])

    return items.select(F.col("item_id").cast("string").alias("item_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "words string, item string")


def _shingles(words: list[bytes]) -> list[bytes]:
    k = min(SHINGLE, len(words))
    return [b" ".join(words[i : i + k]) for i in range(len(words) - k + 1)]


def _hashed(shingle: bytes) -> int:
    words = shingle.split(b" ")
    raw = np.frombuffer(shingle, np.uint8)
    ends = np.cumsum([len(w) + 1 for w in words]) - 1
    starts = ends - [len(w) for w in words]
    return int(run_hashes(span_hashes(raw, starts, ends), len(words))[0])


class WindowIndex:
    """One slice of windows, each under its rarest shingle."""

    def __init__(self, rows: list[tuple[str, list[str]]]):
        self.windows = [w.encode() for w, _ in rows]
        self.items = [sorted(set(i)) for _, i in rows]
        known: dict[bytes, int] = {}  # neighbouring windows share all shingles but one
        self.shingles = []
        for words in (w.split(b" ") for w in self.windows):
            own = _shingles(words)
            for s in own:
                if s not in known:
                    known[s] = _hashed(s)
            self.shingles.append([(min(SHINGLE, len(words)), known[s]) for s in own])
        self.keys: dict[int, np.ndarray] = {k: np.array(sorted({h for x in self.shingles for n, h in x if n == k}), np.uint64) for k in {n for x in self.shingles for n, _ in x}}

    def order(self, counts: dict[tuple[int, int], int]) -> None:
        """Keep of each window only its rarest shingle, ties to the smaller hash."""
        by: dict[tuple[int, int], list[tuple[int, int]]] = {}
        for w, shingles in enumerate(self.shingles):
            at = min(range(len(shingles)), key=lambda i: (counts.get(shingles[i], 0), shingles[i]))
            by.setdefault(shingles[at], []).append((w, at))
        self.prefix: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]] = {}
        for k in {n for n, _ in by}:
            keys = sorted(h for n, h in by if n == k)
            sizes = [len(by[k, h]) for h in keys]
            flat = [x for h in keys for x in by[k, h]]
            self.prefix[k] = (np.array(keys, np.uint64), np.cumsum([0, *sizes]), np.array([w for w, _ in flat]), np.array([a for _, a in flat]))
        self.lengths = np.array([w.count(b" ") + 1 for w in self.windows])
        self.shingles = []

    def hits(self, block: Block) -> Iterator[tuple[int, int, int]]:
        """(row, first word, window) of every window that occurs in a lower-cased block."""
        starts, ends, first = word_spans(block, IS_WORD)
        if not len(starts):
            return
        hashes = span_hashes(block.data, starts, ends)
        for k, (keys, bounds, windows, places) in self.prefix.items():
            found = run_hashes(hashes, k)
            at = np.minimum(np.searchsorted(keys, found), len(keys) - 1)
            where = np.flatnonzero(keys[at] == found)
            many = bounds[at[where] + 1] - bounds[at[where]]
            inner = np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many)
            entry = np.repeat(bounds[at[where]], many) + inner
            begin = np.repeat(where, many) - places[entry]
            row = np.searchsorted(first, np.repeat(where, many), side="right") - 1
            ok = (begin >= first[row]) & (begin + self.lengths[windows[entry]] <= first[row + 1])
            for r, b, w in zip(row[ok].tolist(), begin[ok].tolist(), windows[entry[ok]].tolist(), strict=True):
                n = int(self.lengths[w])
                if b" ".join([block.data[x:y].tobytes() for x, y in zip(starts[b : b + n], ends[b : b + n], strict=True)]) == self.windows[w]:
                    yield r, b - int(first[r]), w


def _slices(items: DataFrame, window: int, slice_windows: int) -> Iterator[WindowIndex]:
    by = item_windows(items, window).groupBy("words").agg(F.sort_array(F.collect_set("item")).alias("items")).sort("words")
    rows: list[tuple[str, list[str]]] = []
    for r in by.toLocalIterator():
        rows.append((r["words"], r["items"]))
        if len(rows) == slice_windows:
            yield WindowIndex(rows)
            rows = []
    if rows:
        yield WindowIndex(rows)


def shingle_counts(docs: DataFrame, keys: dict[int, np.ndarray]) -> dict[tuple[int, int], int]:
    """Occurrences over all documents of the given shingles; tasks send one row for each shingle at most."""
    shared = docs.sparkSession.sparkContext.broadcast(keys)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = shared.value
        sums = {k: np.zeros(len(v), np.int64) for k, v in table.items()}
        for batch in batches:
            for block in blocks(batch.column(0)):
                low = _lowered(block)
                starts, ends, first = word_spans(low, IS_WORD)
                hashes = span_hashes(low.data, starts, ends)
                for k, v in table.items():
                    found = run_hashes(hashes, k)
                    at = np.minimum(np.searchsorted(v, found), len(v) - 1)
                    where = np.flatnonzero(v[at] == found)
                    within = np.searchsorted(first, where, side="right") == np.searchsorted(first, where + k - 1, side="right")
                    sums[k] += np.bincount(at[where[within]], minlength=len(v))
        for k, v in table.items():
            some = np.flatnonzero(sums[k])
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(some), k, np.int32)), pa.array(v[some].view(np.int64)), pa.array(sums[k][some])], ["k", "h", "n"])

    out = docs.select(F.col("text").cast("string").alias("text")).mapInArrow(run, "k int, h long, n long").groupBy("k", "h").agg(F.sum("n").alias("n"))
    return {(r["k"], r["h"] & (2**64 - 1)): r["n"] for r in out.toLocalIterator()}


def find_windows(docs: DataFrame, items: DataFrame, window: int = 10, slice_windows: int = 200_000) -> DataFrame:
    """``docs`` with ``n_words`` and ``hits``: an array of (start word, length, item ids) of all windows that occur.

    docs: any columns, ``text`` among them; columns called ``n_words`` or ``hits`` are replaced.
    items: ``item_id`` and ``text``; other columns are ignored.
    """
    out = docs.drop("n_words", "hits").withColumns({"n_words": F.lit(0).cast("long"), "hits": F.array().cast(T.ArrayType(HIT))})
    schema, spark = out.schema, docs.sparkSession
    text_at, n_at, hits_at = (out.columns.index(x) for x in ("text", "n_words", "hits"))
    hit_type = pa.list_(pa.struct([("start", pa.int32()), ("length", pa.int32()), ("items", pa.list_(pa.string()))]))
    slices, scratch, before = 0, Scratch(spark, "windows"), None
    for index in _slices(items, window, slice_windows):
        index.order(shingle_counts(docs, index.keys))
        if slices:
            written = scratch.cut(out)
            if before is not None:
                scratch.drop(before)
            out = before = written
        shared = spark.sparkContext.broadcast(index)

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            own = shared.value
            for batch in batches:
                column = batch.column(text_at).cast(pa.string())
                counts, found = np.zeros(len(column), np.int64), {}
                for block in blocks(column):
                    low = _lowered(block)
                    counts[block.lo : block.hi] = np.diff(word_spans(low, IS_WORD)[2])
                    for row, start, w in own.hits(low):
                        found.setdefault(block.lo + row, []).append({"start": start, "length": int(own.lengths[w]), "items": own.items[w]})
                columns = list(batch.columns)
                columns[n_at] = pa.array(counts)
                earlier = columns[hits_at].to_pylist() if found else None
                if found:
                    columns[hits_at] = pa.array([(earlier[i] or []) + found.get(i, []) for i in range(len(column))], hit_type)
                yield pa.RecordBatch.from_arrays([c.cast(f.type) if c.type != f.type else c for c, f in zip(columns, batch.schema, strict=True)], schema=batch.schema)

        out = out.mapInArrow(run, schema)
        slices += 1
    if not slices:
        out = out.withColumn("n_words", F.size(F.regexp_extract_all(F.coalesce(F.col("text").cast("string"), F.lit("")), F.lit(r"([^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+)"), 1)).cast("long"))
    return out


def contamination(docs: DataFrame, items: DataFrame, window: int = 10, slice_windows: int = 200_000) -> DataFrame:
    """``docs`` with ``n_words``, ``n_hit`` (words inside any occurrence), ``items`` (sorted ids) and ``contaminated``; such columns are replaced."""
    found = find_windows(docs.drop("n_hit", "items", "contaminated"), items, window, slice_windows)
    ordered = F.array_sort(F.transform("hits", lambda h: F.struct(h["start"].alias("a"), (h["start"] + h["length"]).alias("b"))))
    none = F.struct(F.lit(0).alias("end"), F.lit(0).cast("long").alias("n"))
    covered = F.aggregate(ordered, none, lambda s, x: F.struct(F.greatest(s["end"], x["b"]).alias("end"), (s["n"] + F.greatest(F.lit(0), x["b"] - F.greatest(s["end"], x["a"]))).alias("n")))["n"]
    return (
        found.withColumn("n_hit", covered)
        .withColumn("items", F.array_sort(F.array_distinct(F.flatten(F.transform("hits", lambda h: h["items"])))))
        .withColumn("contaminated", F.col("n_hit") > 0)
        .drop("hits")
    )
