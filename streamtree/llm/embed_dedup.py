"""Embedding near-dedup by counting collisions of one-dimensional projections.

Vectors are scaled to length 1 and projected on random directions. A pair collides on a projection if one lies in the
window centred at the other. Windows of single projections hold a fixed share of all vectors, so pairs are sought by
tables: a table has one sorted projection, and ``k`` further ones, cut into cells of a random offset, that say which
vectors are sorted together. A pair is met in a table if it shares the cell and collides on the table's sorted
projection. Of a pair that is met, collisions are counted over the sorted projections of all tables; pairs with at
least the calibrated count are verified by their cosine in double precision. A pair is judged in the first table that
meets it, so its link is counted once and never leaves the task: what is sent on are link counts by vector and chains
that hold the linked vectors together.

Calibration: cell counts grow with the number of vectors such that a cell keeps about ``CELL`` of them; the number of
tables and the count come from the normal law of a projected difference at the threshold, for a recall of ``recall``
at the threshold itself (closer pairs are met more often).

Equal vectors are drawn together before the search. A cell of more than ``most`` vectors is cut into blocks, each pair
of blocks being one group, so no task holds more than two blocks; nothing is dropped.
Vectors that are null, zero, or hold null or non-finite components link with nothing, nor do rows without an id;
vectors of different lengths never link with each other.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.store import Scratch
from .components import components
from .simhash import _forest

CELL = 48
WIDE = 1.5
WINDOW = 0.5


def _within(x: float) -> float:
    return math.erf(x / math.sqrt(2))


@dataclass(frozen=True)
class Plan:
    """Tables, cell projections of a table, and the collision count that a pair needs."""

    tables: int
    k: int
    count: int
    similarity: float
    seed: int

    @classmethod
    def fit(cls, n: int, similarity: float, recall: float, seed: int = 11) -> Plan:
        apart = math.sqrt(2 - 2 * similarity)  # of unit vectors at the threshold: deviation of their projections' difference
        same = 1 - apart * math.sqrt(2 / math.pi) / WIDE
        collide = _within(WINDOW / apart)
        others = sum((0.5 * (_within((i + 1) * WIDE) - _within(i * WIDE))) ** 2 for i in range(6)) * 2  # chance that two vectors without likeness share a cell
        k = max(1, math.ceil(math.log(max(2, n / CELL)) / -math.log(others)))
        met = same**k * collide
        miss = (1 - recall) / 2
        tables = max(4, math.ceil(math.log(miss) / math.log(1 - met)))
        tail, count = 0.0, 0
        while count < tables:  # the largest count that pairs at the threshold reach often enough
            tail += math.comb(tables, count) * collide**count * (1 - collide) ** (tables - count)
            if tail > miss:
                break
            count += 1
        return cls(tables, k, count, similarity, seed)

    def directions(self, d: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        rng = np.random.RandomState(self.seed + d)
        return rng.standard_normal((d, self.tables)), rng.standard_normal((d, self.tables * self.k)), rng.uniform(0, WIDE, self.tables * self.k)

    def place(self, unit: np.ndarray, known: dict) -> tuple[np.ndarray, np.ndarray]:
        """Sorted projections and cells (hashed) of each table."""
        d = unit.shape[1]
        if d not in known:
            known[d] = self.directions(d)
        lines, cells, offsets = known[d]
        # single rows and many must give the same cells, so sums run in a fixed order
        at = np.floor((np.einsum("nd,dm->nm", unit, cells, optimize=False) + offsets) / WIDE).astype(np.int64)
        h = np.full((len(unit), self.tables), np.uint64(d + 1))
        for j in range(self.k):
            h = (h ^ at[:, j :: self.k][:, : self.tables].astype(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
            h ^= h >> np.uint64(32)
        return np.einsum("nd,dm->nm", unit, lines, optimize=False), h.view(np.int64)


def _matrix(column: pa.Array) -> np.ndarray:
    return np.asarray(column.flatten(), np.float64).reshape(len(column), -1)


def _unit(x: np.ndarray) -> np.ndarray:
    return x / np.sqrt((x * x).sum(1))[:, None]


def usable(vector: str) -> F.Column:
    """Whether a vector has a direction."""
    v = F.col(vector)
    bad = F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return F.coalesce(v.isNotNull() & ~bad & F.exists(v, lambda x: x != 0), F.lit(False))


def _search(plan: Plan, node: np.ndarray, copies: np.ndarray, block: np.ndarray, group: np.ndarray, table: np.ndarray, halves: np.ndarray, vectors: np.ndarray, known: dict) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(node, linked copies, chain partner) of all groups given; ``halves``: only pairs of different blocks count."""
    unit = _unit(vectors)
    lines, cells = plan.place(unit, known)
    own = lines[np.arange(len(node)), table]
    order = np.lexsort((own, group))
    node, copies, block, group, table, halves, unit, lines, cells, own = (x[order] for x in (node, copies, block, group, table, halves, unit, lines, cells, own))
    step = np.cumsum(np.r_[0, group[1:] != group[:-1]]) * 1024.0 + own
    last = np.searchsorted(step, step + WINDOW, side="right")
    many = last - np.arange(len(node)) - 1
    counts = np.zeros(len(node), np.int64)
    chains: list[tuple[np.ndarray, np.ndarray]] = []
    total, lo = np.cumsum(many), 0
    while lo < len(node):
        base = total[lo - 1] if lo else 0
        hi = max(lo + 1, int(np.searchsorted(total, base + 60_000, side="right")))
        size = many[lo:hi]
        a = np.repeat(np.arange(lo, hi), size)
        b = a + 1 + np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size)
        lo = hi
        ok = ~halves[a] | (block[a] != block[b])
        a, b = a[ok], b[ok]
        close = np.abs(lines[a] - lines[b]) <= WINDOW
        ok = close.sum(1) >= plan.count
        a, b, close = a[ok], b[ok], close[ok]
        before = close & (cells[a] == cells[b]) & (np.arange(plan.tables) < table[a][:, None])
        ok = ~before.any(1)
        a, b = a[ok], b[ok]
        ok = np.einsum("nd,nd->n", unit[a], unit[b]) >= plan.similarity
        a, b = a[ok], b[ok]
        np.add.at(counts, a, copies[b])
        np.add.at(counts, b, copies[a])
        if len(a):
            chains.append(_forest(node[a], node[b]))
    some = np.flatnonzero(counts)
    yield node[some], counts[some], np.full(len(some), -1)
    if chains:
        x, y = _forest(*(np.concatenate([c[k] for c in chains]) for k in (0, 1)))
        yield x, np.zeros(len(x), np.int64), y


def near_duplicates(rows: DataFrame, similarity: float = 0.95, recall: float = 0.995, most: int = 4096, vec_id: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """(vec_id, n_links, component_id, kept) of every row: other vectors linked with it, the smallest id reachable by links, and whether that is its own."""
    spark = rows.sparkSession
    scratch = Scratch(spark, "collisions")
    source = rows.select(F.col(vec_id).alias("vec_id"), F.col(vector).alias("v"))
    source = source.withColumn("v", F.when(usable("v") & F.col("vec_id").isNotNull(), F.col("v")))
    groups = source.where("v is not null").groupBy("v").agg(F.min("vec_id").alias("first"), F.count("*").alias("copies"))
    nodes = scratch.cut(groups.withColumn("node", F.monotonically_increasing_id()))
    plan, known = Plan.fit(nodes.count(), similarity, recall), {}

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, 512):
                part = batch.slice(lo, 512)
                size = np.asarray(part.column(0).value_lengths())
                for d in np.unique(size):
                    own = part.filter(pa.array(size == d))
                    _, cells = plan.place(_unit(_matrix(own.column(0))), known)
                    at = np.tile(np.arange(own.num_rows), plan.tables)
                    yield pa.RecordBatch.from_arrays([pa.array(np.repeat(np.arange(plan.tables, dtype=np.int32), own.num_rows)), pa.array(cells.T.reshape(-1)), *(own.column(k).take(pa.array(at)) for k in (1, 2))], ["t", "cell", "node", "copies"])

    dealt = nodes.select("v", "node", "copies").mapInArrow(deal, "t int, cell long, node long, copies long")
    sizes = dealt.groupBy("t", "cell").agg(F.count("*").alias("n")).where("n > 1")
    met = scratch.cut(sizes.withColumn("blocks", F.ceil(F.col("n") / most).cast("int")).drop("n"))
    # cells of one vector go no further
    kept = dealt.join(met, ["t", "cell"]).withColumn("block", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
    pairs = F.when(F.col("blocks") == 1, F.array(F.struct(F.lit(0).alias("i"), F.lit(0).alias("j")))).otherwise(
        F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda k: F.struct(F.least(k, F.col("block")).alias("i"), F.greatest(k, F.col("block")).alias("j")))
    )
    kept = kept.withColumn("pair", F.explode(pairs)).select("node", "t", "cell", "copies", "block", "pair.i", "pair.j")
    kept = kept.join(nodes.select("node", "v"), "node").select("t", F.xxhash64("t", "cell", "i", "j").alias("g"), "node", "copies", "block", (F.col("i") != F.col("j")).alias("halves"), "v")

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def whole(table: pa.Table) -> Iterator[pa.RecordBatch]:
            if not table.num_rows:
                return
            lists = table.column("v").combine_chunks()
            size = np.asarray(lists.value_lengths())
            columns = [np.asarray(table.column(c)) for c in ("node", "copies", "block", "g", "t", "halves")]
            for d in np.unique(size):
                at = size == d
                for x, n, y in _search(plan, *(c[at] for c in columns), _matrix(lists.filter(pa.array(at))), known):
                    yield pa.RecordBatch.from_arrays([pa.array(x), pa.array(n), pa.array(y, mask=y < 0)], ["a", "n", "b"])

        held: list[pa.RecordBatch] = []
        rows_held = 0
        for batch in batches:
            held.append(batch)
            rows_held += batch.num_rows
            if rows_held > 4 * most:  # whole groups go; the last one may go on
                table = pa.Table.from_batches(held)
                g = np.asarray(table.column("g"))
                cut = int(np.flatnonzero(g != g[-1])[-1]) + 1 if (g != g[-1]).any() else 0
                yield from whole(table.slice(0, cut))
                held = table.slice(cut).to_batches()
                rows_held -= cut
        if held:
            yield from whole(pa.Table.from_batches(held))

    found = scratch.cut(kept.repartition("g").sortWithinPartitions("g").mapInArrow(search, "a long, n long, b long"))
    links = found.where("b is null").groupBy(F.col("a").alias("node")).agg(F.sum("n").alias("linked"))
    roots = components(found.where("b is not null").select("a", "b"), scratch)
    named = scratch.cut(nodes.select("node", "first").join(roots, "node"))
    least = scratch.cut(named.groupBy("root").agg(F.min("first").alias("least")))
    near = scratch.cut(named.join(least, "root").select("node", "least"))
    by = nodes.join(links, "node", "left").join(near, "node", "left")
    final = scratch.cut(by.select("v", (F.col("copies") - 1 + F.coalesce("linked", F.lit(0))).alias("n_links"), F.coalesce("least", "first").alias("component_id")))
    one = F.lit(0).cast("long").alias("n_links")
    alone = source.where("v is null").select("vec_id", one, F.col("vec_id").alias("component_id"))
    out = source.where("v is not null").join(final, "v").select("vec_id", "n_links", "component_id").unionByName(alone)
    return out.withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(False)))
