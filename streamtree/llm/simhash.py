"""SimHash near-dedup over a Gray-order hierarchical index.

Fingerprints: 64 bits over the XXH64 values of word shingles; a bit is set if it is set in over half of them.

Links at ``distance`` or fewer differing bits are searched among the distinct fingerprints. They are dealt out by
pigeonhole: of ``distance + 1`` segments two linked fingerprints share one at least, so each fingerprint goes once to
the bucket of each of its segments, turned round such that this segment's bits come first. A bucket's fingerprints
are sorted by Gray rank, which keeps those with common leading bits together and sets neighbours one bit apart. Over
the sorted run stands a hierarchy: an upper node stands for a run of fingerprints that share the bits under a mask,
and holds that pattern once. The search walks pairs of nodes level by level, adds the bits in which their patterns
differ to what the levels above had, and drops the two whole groups once the sum is over the distance. Pairs of
groups that can't exceed the distance any more are linked by a chain at once.

A bucket of more than ``most`` distinct fingerprints isn't searched by one task: its other bits are cut into ``distance + 1`` segments
again, one of which two linked members must share too, and its members are dealt out to the finer buckets, again and again while these are too large
and have more bits left than the distance. The index is the same for all of them: the bits that a bucket's members share come first.

Repeated rows and copies meet in one fingerprint first. Texts without words (null ones too) have fingerprint zero and
are linked like any other.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.store import Scratch
from .blocks import blocks
from .components import components

BITS = 64
_ONE = np.uint64(1)
_TABLE = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))


def fingerprint(hashes: np.ndarray) -> int:
    """The bits that are set in over half of the hashes."""
    if not len(hashes):
        return 0
    counts = np.zeros(BITS, np.int64)
    for lo in range(0, len(hashes), 1 << 16):
        part = np.ascontiguousarray(hashes[lo : lo + (1 << 16)]).view(np.uint8).reshape(-1, 8)
        counts += np.unpackbits(part, axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(counts * 2 > len(hashes), bitorder="little").view(np.uint64)[0])


def shingle_hashes(text: bytes, words: int) -> np.ndarray:
    """XXH64 (seed 42) of the space-joined word shingles of a text, repeats included."""
    split = text.translate(_TABLE).split()
    if not split:
        return np.zeros(0, np.uint64)
    joined = b" ".join(split)
    if len(split) <= words:
        return np.array([xxhash.xxh64_intdigest(joined, 42)], np.uint64)
    lengths = np.fromiter(map(len, split), np.int64, len(split))
    ends = np.cumsum(lengths + 1) - 1
    starts = ends - lengths
    digest = xxhash.xxh64_intdigest
    n = len(split) - words + 1
    return np.fromiter((digest(joined[a:b], 42) for a, b in zip(starts[:n].tolist(), ends[words - 1 :].tolist(), strict=True)), np.uint64, n)


def with_fingerprints(docs: DataFrame, words: int = 3, column: str = "fp", text: str = "text") -> DataFrame:
    """``docs`` with the fingerprint of each row as a long of the same bits; a column of that name is replaced."""
    out = docs.drop(column).withColumn(column, F.lit(0).cast("long"))
    text_at = out.columns.index(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = np.zeros(batch.num_rows, np.uint64)
            for block in blocks(batch.column(text_at).cast(pa.string())):
                for i in range(block.hi - block.lo):
                    found[block.lo + i] = fingerprint(shingle_hashes(block.text(i), words))
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(found.view(np.int64))], schema=batch.schema)

    return out.mapInArrow(run, out.schema)


def gray_rank(x: np.ndarray) -> np.ndarray:
    """Places of values in the order of the reflected Gray code."""
    x = x.copy()
    for k in (1, 2, 4, 8, 16, 32):
        x ^= x >> np.uint64(k)
    return x


class GrayIndex:
    """The hierarchy over values whose leading ``shared`` bits are common within each bucket.

    Levels are cut at ``steps`` bits; level k has a node for each run of values with the same bits down to its cut.
    ``pattern`` of a node are the bits between its level's cut and the one above, under that mask.
    """

    def __init__(self, values: np.ndarray, shared: int, step: int = 8):
        self.values = values[np.argsort(gray_rank(values), kind="stable")]
        self.cuts = [shared, *range(shared + step, BITS, step), BITS] if shared < BITS else [BITS]
        self.levels: list[tuple[np.ndarray, np.ndarray]] = []  # first value of each node (one more), pattern
        above = 0
        for cut in self.cuts:
            masked = self.values >> np.uint64(BITS - cut) if cut else np.zeros(len(values), np.uint64)
            new = np.flatnonzero(np.r_[True, masked[1:] != masked[:-1]]) if len(values) else np.zeros(0, np.int64)
            width = cut - above
            pattern = masked[new] & np.uint64((1 << width) - 1) if width < BITS else masked[new]
            self.levels.append((np.r_[new, len(values)], pattern))
            above = cut

    def links(self, distance: int) -> tuple[np.ndarray, np.ndarray]:
        """Pairs of values within the distance that share their bucket: all of them, but only a chain within groups that the distance can't part."""
        outs: list[tuple[np.ndarray, np.ndarray]] = []
        first, _ = self.levels[0]
        roots = np.flatnonzero(np.diff(first) > 1)
        for lo in range(0, len(roots), 4096):
            part = roots[lo : lo + 4096]
            self._walk(1, part, part, np.zeros(len(part), np.int64), distance, outs)
        if not outs:
            return np.zeros(0, np.uint64), np.zeros(0, np.uint64)
        return np.concatenate([a for a, _ in outs]), np.concatenate([b for _, b in outs])

    def _walk(self, level: int, a: np.ndarray, b: np.ndarray, apart: np.ndarray, distance: int, outs: list) -> None:
        upper = self.levels[level - 1][0]
        if level == len(self.levels):
            other = a != b
            outs.append((self.values[upper[a[other]]], self.values[upper[b[other]]]))
            return
        left = BITS - self.cuts[level - 1]
        sure = apart + left <= distance
        if sure.any():
            for x, y in zip(a[sure].tolist(), b[sure].tolist(), strict=True):
                run = np.r_[self.values[upper[x] : upper[x + 1]], self.values[upper[y] : upper[y + 1]]]
                outs.append((run[:-1], run[1:]))
            a, b, apart = a[~sure], b[~sure], apart[~sure]
        first, pattern = self.levels[level]
        bounds = np.searchsorted(first[:-1], upper)
        na, nb = bounds[a + 1] - bounds[a], bounds[b + 1] - bounds[b]
        size = na * nb
        room = 1 << 20
        lo = 0
        total = np.cumsum(size)
        while lo < len(a):
            base = total[lo - 1] if lo else 0
            hi = max(lo + 1, int(np.searchsorted(total, base + room, side="right")))
            s = slice(lo, hi)
            many = size[s]
            inner = np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many)
            wide = np.repeat(nb[s], many)
            x = np.repeat(bounds[a[s]], many) + inner // wide
            y = np.repeat(bounds[b[s]], many) + inner % wide
            d = np.repeat(apart[s], many) + np.bitwise_count(pattern[x] ^ pattern[y])
            same = np.repeat(a[s] == b[s], many)
            keep = (d <= distance) & (~same | (x <= y))
            single = (x == y) & (first[x + 1] - first[x] == 1)
            keep &= ~single
            if keep.any():
                self._walk(level + 1, x[keep], y[keep], d[keep], distance, outs)
            lo = hi


def _forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links with those left out that close a ring."""
    nodes, at = np.unique(np.r_[a, b], return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    label = np.arange(len(nodes))
    while True:  # labels sink to the smallest of the component
        low = np.minimum(label[x], label[y])
        new = label.copy()
        np.minimum.at(new, label[x], low)
        np.minimum.at(new, label[y], low)
        new = new[new]
        if (new == label).all():
            break
        label = new
    some = np.flatnonzero(label != np.arange(len(nodes)))
    return nodes[some], nodes[label[some]]


def _runs(mask: int) -> list[tuple[int, int]]:
    """(first bit from the top, bits) of the stretches of set bits, then of the others."""
    out = []
    for wanted in ("1", "0"):
        bits, at = f"{mask:064b}", 0
        while at < BITS:
            n = 1
            while at + n < BITS and bits[at + n] == bits[at]:
                n += 1
            if bits[at] == wanted:
                out.append((at, n))
            at += n
    return out


def arranged(x: np.ndarray, mask: int) -> np.ndarray:
    """Values with the bits under a mask first, in their order, and then the others."""
    out = np.zeros_like(x)
    for at, n in _runs(mask):
        if n == BITS:
            return x.copy()
        out = (out << np.uint64(n)) | ((x >> np.uint64(BITS - at - n)) & np.uint64((1 << n) - 1))
    return out


def put_back(x: np.ndarray, mask: int) -> np.ndarray:
    """The inverse of ``arranged``."""
    out, left = np.zeros_like(x), BITS
    for at, n in _runs(mask):
        if n == BITS:
            return x.copy()
        left -= n
        out |= ((x >> np.uint64(left)) & np.uint64((1 << n) - 1)) << np.uint64(BITS - at - n)
    return out


def finer(mask: int, parts: int) -> list[int]:
    """The mask with each of ``parts`` equal segments of its other bits, from the top."""
    free = [b for b in range(BITS - 1, -1, -1) if not mask >> b & 1]
    cuts = [round(len(free) * i / parts) for i in range(parts + 1)]
    return [mask | sum(1 << b for b in free[a:z]) for a, z in zip(cuts, cuts[1:], strict=False)]


def _signed(x: int) -> int:
    return x - (1 << BITS) if x >> (BITS - 1) else x


def links(fps: DataFrame, distance: int = 2, most: int = 20_000) -> DataFrame:
    """(a, b): links between distinct fingerprints (``fps``: fp long) that join all pairs within ``distance`` bits; rings are left out where one task sees them."""
    spark = fps.sparkSession
    scratch = Scratch(spark, "simhash-buckets")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def search(masks: np.ndarray, values: np.ndarray) -> Iterator[pa.RecordBatch]:
            for m in np.unique(masks):
                mask = int(m) & (1 << BITS) - 1
                x, y = _forest(*GrayIndex(arranged(values[masks == m], mask), mask.bit_count()).links(distance))
                yield pa.RecordBatch.from_arrays([pa.array(put_back(z, mask).view(np.int64)) for z in (x, y)], ["a", "b"])

        held: list[tuple[np.ndarray, np.ndarray]] = []
        size = 0
        for batch in batches:
            held.append((batch.column(0).to_numpy(zero_copy_only=False), batch.column(1).to_numpy(zero_copy_only=False).view(np.uint64)))
            size += batch.num_rows
            if size > 1 << 20:  # whole buckets go; the last one may go on
                masks, values = (np.concatenate(x) for x in zip(*held, strict=True))
                keys = values & masks.view(np.uint64)
                last = (masks == masks[-1]) & (keys == keys[-1])
                yield from search(masks[~last], values[~last])
                held, size = [(masks[last], values[last])], int(last.sum())
        if held:
            yield from search(*(np.concatenate(x) for x in zip(*held, strict=True)))

    masks = finer(0, distance + 1)
    here = fps.select("fp", F.explode(F.array(*[F.lit(_signed(m)) for m in masks])).alias("mask")).withColumn("key", F.expr("fp & mask"))
    found = None
    while True:
        # a mask that leaves no more bits than the distance has buckets of 2 ** distance members at most
        crowded = here.groupBy("mask", "key").agg(F.count("*").alias("n")).where((F.col("n") > most) & (F.bit_count("mask") < BITS - distance)).select("mask", "key")
        crowded = scratch.cut(crowded)
        hot = sorted(r["mask"] for r in crowded.select("mask").distinct().collect())  # at most (distance + 1) ** round masks
        calm = here.join(crowded, ["mask", "key"], "left_anti") if hot else here
        own = calm.select("mask", "fp", "key").repartition("mask", "key").sortWithinPartitions("mask", "key").select("mask", "fp").mapInArrow(run, "a long, b long")
        found = own if found is None else found.unionByName(own)
        if not hot:
            return found
        deeper = spark.createDataFrame([(m, _signed(f)) for m in hot for f in finer(m & (1 << BITS) - 1, distance + 1)], "mask long, finer long")
        inside = here.join(crowded, ["mask", "key"], "left_semi").join(F.broadcast(deeper), "mask")
        here = scratch.cut(inside.select("fp", F.col("finer").alias("mask"), F.expr("fp & finer").alias("key")).distinct())


def near_duplicates(docs: DataFrame, distance: int = 2, words: int = 3, most: int = 20_000, doc_id: str = "doc_id") -> DataFrame:
    """(doc_id, fp, component_id) of every row: its fingerprint and the smallest id reachable over links, its own included.

    Null ids take part in links; a component of such rows alone has a null component_id.
    """
    spark = docs.sparkSession
    scratch = Scratch(spark, "simhash")
    prints = scratch.cut(with_fingerprints(docs.select(F.col(doc_id).alias("doc_id"), F.col("text").cast("string").alias("text")), words).select("doc_id", "fp"))
    firsts = scratch.cut(prints.groupBy("fp").agg(F.min("doc_id").alias("first")))
    members = scratch.cut(components(links(firsts.select("fp"), distance, most), scratch).select(F.col("node").alias("fp"), "root"))
    named = scratch.cut(members.join(firsts, "fp").select("fp", "root", "first"))
    ids = scratch.cut(named.groupBy("root").agg(F.min("first").alias("least")))
    merged = scratch.cut(named.join(ids, "root").select("fp", "least"))
    final = scratch.cut(firsts.join(merged, "fp", "left").select("fp", F.coalesce("least", "first").alias("component_id")))
    return prints.join(final, "fp").select("doc_id", "fp", "component_id")
