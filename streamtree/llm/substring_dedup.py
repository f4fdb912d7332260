"""Substring dedup: content-defined chunks by a gear rolling hash, deduplicated by digest.

A gear hash of the last 32 bytes rolls over the text: the hash is shifted by a bit and the next byte's gear is added. A
chunk ends where the hash is the largest of the ``reach`` places on either side, so ends hang on nearby bytes alone:
after an insertion the old ends are found again within a window's length. Chunks therefore vary in size, from ``reach``
bytes up, about twice that on average. In a passage that repeats a short period over and over all peaks are equal; there every
k-th ends a chunk, so that such passages have copied chunks wherever they begin.

Chunks with the same 128-bit digest are copies. A repeat is a run of neighbouring copied chunks of at least ``least``
bytes, or one that a copied passage of over 50 words may surround: single short chunks that happen to recur are left alone.
A copied passage reaches less than ``reach + 32`` bytes beyond the chunk before its run and less than ``reach`` beyond the one
after it, as ends further inside are found in every copy; so a run with at most 50 words begun between these places has no such
passage, and any other may have. A passage without two chunk ends that far inside has no whole chunk and can't be found. Of each chunk the occurrence that stays is the first by
(doc_id, place); all others may be removed. A run that holds both kinds is cut into spans where the kind changes, so that
what follows or precedes a known passage stays once.

Null texts have no chunks. Ids may be of any type that can be ordered; rows without one come after all others. A row is told apart by its id and
its text, so different texts of one id (or of none) have their own spans. Repeated rows repeat each other: with the same doc_id the place
decides, and rows that agree in both keep their text.

The first of each digest is found by an aggregation that is partial in each task, so a chunk that every document holds is no hot key of it.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.store import Scratch
from .blocks import Block, blocks

REACH = 20


def gears() -> np.ndarray:
    """A pseudo-random 32-bit number for each byte."""
    return np.array([xxhash.xxh32_intdigest(bytes([b]), 20) for b in range(256)], np.uint32)


_GEARS = gears()


def rolling(data: np.ndarray) -> np.ndarray:
    """Gear hash after each byte, of the 32 bytes up to it."""
    h = _GEARS[data]
    for k in range(5):  # sums of windows of twice the length
        n = 1 << k
        h[n:] += h[:-n].copy() << np.uint32(n)
    return h


def _largest(h: np.ndarray, reach: int) -> np.ndarray:
    """Largest of each place and the ``reach - 1`` after it."""
    n, have = len(h), 1
    out = h.copy()
    while have < reach:
        step = min(have, reach - have)
        out[: n - step] = np.maximum(out[: n - step], out[step:])
        have += step
    return out


def _inside(at: np.ndarray, block: Block, reach: int) -> np.ndarray:
    """Places whose hash and comparison windows lie within their row."""
    row = np.searchsorted(block.offsets, at - 1, side="right") - 1
    return at[(at - block.offsets[row] > reach + 32) & (block.offsets[row + 1] - at >= reach)]


def _thinned(at: np.ndarray, block: Block, reach: int) -> np.ndarray:
    """Of the equal peaks of a periodic passage every k-th, k periods being ``reach`` bytes or a little more."""
    if not len(at):
        return at
    row = np.searchsorted(block.offsets, at - 1, side="right")
    new = np.r_[True, (np.diff(at) > reach) | (row[1:] != row[:-1])]
    run = np.cumsum(new) - 1
    start = np.flatnonzero(new)
    period = np.where(np.r_[start[1:], len(at)] - start > 1, at[np.minimum(start + 1, len(at) - 1)] - at[start], reach)
    return at[(np.arange(len(at)) - start[run]) % -(-reach // period)[run] == 0]


def chunk_ends(block: Block, reach: int = REACH) -> tuple[np.ndarray, np.ndarray]:
    """Ends of the chunks of a block and, per row, the number of its first chunk (one more than rows)."""
    n = len(block.data)
    ends = block.offsets[1:]
    if n > reach:
        h = rolling(block.data)
        ahead = _largest(h, reach)  # of [i, i + reach)
        peak, tied = np.zeros(n, bool), np.zeros(n, bool)
        m = n - reach
        if m > reach:
            left, here, right = ahead[: m - reach], h[reach:m], ahead[reach + 1 : m + 1]
            peak[reach:m] = (here > left) & (here >= right)
            tied[reach:m] = (here == left) & (here >= right)
        at = np.r_[_inside(np.flatnonzero(peak) + 1, block, reach), _thinned(_inside(np.flatnonzero(tied) + 1, block, reach), block, reach)]
        ends = np.union1d(at, block.offsets[1:])
    ends = np.unique(ends[ends > 0])
    return ends, np.searchsorted(ends, block.offsets, side="right")


def _around(block: Block, starts: np.ndarray, ends: np.ndarray, row: np.ndarray, first: np.ndarray, reach: int) -> tuple[np.ndarray, np.ndarray]:
    """Words of the row begun before the earliest place a copied passage around each chunk can begin, and before the latest it can end."""
    if not len(ends):
        return np.zeros(0, np.int32), np.zeros(0, np.int32)
    solid = block.data > 32
    begun = solid.copy()
    begun[1:] &= ~solid[:-1]
    edges = block.offsets[:-1][block.offsets[:-1] < len(solid)]
    begun[edges] = solid[edges]
    words = np.r_[0, np.cumsum(begun, dtype=np.int32)]
    lo, hi = block.offsets[row], block.offsets[row + 1]
    k = np.arange(len(ends))
    before = starts[np.maximum(k - 1, first[row])] - (reach + 32)
    after = ends[np.minimum(k + 1, first[row + 1] - 1)] + reach
    return (words[np.maximum(before, lo)] - words[lo]).astype(np.int32), (words[np.minimum(after, hi)] - words[lo]).astype(np.int32)


def chunks(docs: DataFrame, reach: int = REACH) -> DataFrame:
    """(doc_id, t, k, lo, hi, w1, w2, d1, d2): every chunk with its place and digest, ``t`` being a hash of its row's text; a copied passage that has this chunk as its first begins after ``w1`` words of the row at least, one that has it as its last ends after ``w2`` at most."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for block in blocks(batch.column(2), 1 << 20):
                ends, first = chunk_ends(block, reach)
                starts = np.r_[0, ends[:-1]] if len(ends) else ends
                raw = block.data.tobytes()
                digests = b"".join([xxhash.xxh3_128_digest(raw[a:b]) for a, b in zip(starts.tolist(), ends.tolist(), strict=True)])
                two = np.frombuffer(digests, "<i8").reshape(-1, 2)
                size = np.diff(first)
                row = np.repeat(np.arange(block.hi - block.lo), size)
                base = block.offsets[row]
                w1, w2 = _around(block, starts, ends, row, first, reach)
                for lo in range(0, len(ends), 1 << 16):
                    s = slice(lo, lo + (1 << 16))
                    at = pa.array(block.lo + row[s])
                    yield pa.RecordBatch.from_arrays(
                        [batch.column(0).take(at), batch.column(1).take(at), *(pa.array(x) for x in ((np.arange(len(ends)) - first[row])[s].astype(np.int32), (starts - base)[s].astype(np.int32), (ends - base)[s].astype(np.int32), w1[s], w2[s], np.ascontiguousarray(two[s, 0]), np.ascontiguousarray(two[s, 1])))],
                        ["doc_id", "t", "k", "lo", "hi", "w1", "w2", "d1", "d2"],
                    )

    source = docs.select("doc_id", _text_hash().alias("t"), F.col("text").cast("string").alias("text")).where("text is not null")
    return source.mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, t long, k int, lo int, hi int, w1 int, w2 int, d1 long, d2 long")


def _text_hash() -> F.Column:
    return F.xxhash64(F.col("text").cast("string"))


def _place(doc_id: T.DataType) -> F.Column:
    """What occurrences are ordered by: the id, those without one last, and the byte. For whole numbers it is one number, so that aggregations stay hashed."""
    if isinstance(doc_id, T.IntegralType):
        return F.coalesce(F.col("doc_id").cast("decimal(20,0)"), F.lit(str(10**19)).cast("decimal(20,0)")) * F.lit(1 << 31) + F.col("lo")
    return F.struct(F.col("doc_id").isNull().alias("none"), F.col("doc_id").alias("id"), F.col("lo").alias("lo"))


def repeats(docs: DataFrame, least: int = 150, reach: int = REACH, most_words: int = 50) -> DataFrame:
    """(doc_id, t, lo, hi, first): spans of the runs of copied chunks by byte place; ``first`` if every chunk of the span is where it occurs first."""
    scratch = Scratch(docs.sparkSession, "chunks")
    all_chunks = chunks(docs, reach)  # cut twice: reading the texts again costs less than writing and reading all chunks
    place = _place(docs.schema["doc_id"].dataType)
    firsts = all_chunks.groupBy("d1", "d2").agg(F.count("*").alias("n"), F.min(place).alias("first")).where("n > 1").select("d1", "d2", "first")
    firsts = scratch.cut(firsts)
    copied = scratch.cut(all_chunks.join(firsts, ["d1", "d2"]).select("doc_id", "t", "k", "lo", "hi", "w1", "w2", place.eqNullSafe(F.col("first")).alias("own")))
    row = ("doc_id", "t")
    by = Window.partitionBy(*row).orderBy("k")
    turned = F.coalesce(F.col("own") != F.lag("own").over(by), F.lit(False)).cast("int")
    rows = copied.distinct().select("*", (F.col("k") - F.row_number().over(by)).alias("run"), turned.alias("turned")).withColumn("part", F.sum("turned").over(by.rowsBetween(Window.unboundedPreceding, 0)))
    parts = rows.groupBy(*row, "run", "part").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.min("own").alias("first"), F.min("w1").alias("w1"), F.max("w2").alias("w2"))
    whole = Window.partitionBy(*row, "run")
    across = lambda a, b: F.max(b).over(whole) - F.min(a).over(whole)
    sizes = parts.select(*row, "lo", "hi", "first", across("lo", "hi").alias("size"), across("w1", "w2").alias("words"))
    return sizes.where((F.col("size") >= least) | (F.col("words") > most_words)).drop("size", "words")


def with_repeats(docs: DataFrame, least: int = 150, reach: int = REACH) -> DataFrame:
    """(doc_id, n_bytes, n_spans, repeat_bytes, removable_bytes, has_repeat, spans) of every row; ``spans``: "lo-hi" of each span in order, with ``*`` for the first occurrence."""
    found = repeats(docs, least, reach)
    size = F.col("hi") - F.col("lo")
    by = found.groupBy(F.col("doc_id").alias("__id"), F.col("t").alias("__t")).agg(
        F.count("*").alias("n_spans"),
        F.sum(size).alias("repeat_bytes"),
        F.sum(F.when(F.col("first"), 0).otherwise(size)).alias("removable_bytes"),
        F.array_sort(F.collect_list(F.struct("lo", "hi", "first"))).alias("spans"),
    )
    rows = docs.select("doc_id", _text_hash().alias("t"), F.coalesce(F.octet_length(F.col("text").cast("string")), F.lit(0)).cast("long").alias("n_bytes"))
    spans = F.transform(F.coalesce("spans", F.array().cast("array<struct<lo:int,hi:int,first:boolean>>")), lambda s: F.concat(s["lo"].cast("string"), F.lit("-"), s["hi"].cast("string"), F.when(s["first"], "*").otherwise("")))
    nought = lambda c: F.coalesce(F.col(c), F.lit(0)).cast("long").alias(c)
    return rows.join(by, F.col("doc_id").eqNullSafe(F.col("__id")) & (F.col("t") == F.col("__t")), "left").select("doc_id", "n_bytes", nought("n_spans"), nought("repeat_bytes"), nought("removable_bytes"), F.coalesce(F.col("n_spans") > 0, F.lit(False)).alias("has_repeat"), F.array_join(spans, ",").alias("spans"))
