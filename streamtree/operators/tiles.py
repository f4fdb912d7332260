"""Tables of distances between blocks of queries and objects in memory, of which the nearest alone, or each pair as two ids and a number, leave a task.

A window is sent once for its block and not once for each pair it is in.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.distance import MANY, erp_cells, metric, narrow, pairs_distance

#: Cells of a table that are filled at once.
CELLS = 1 << 15


def table(name: str, q: np.ndarray, o: np.ndarray, gap: float = 0) -> np.ndarray:
    """Distances of each row of ``q`` from each row of ``o``."""
    m = metric(name)
    if m.even and q.shape[1] != o.shape[1]:
        raise ValueError(f"{name} needs windows of one length")
    kind = np.int64 if m.integral and q.dtype.kind == o.dtype.kind == "i" else float
    if 0 < len(q) * len(o) < MANY and q.size and o.size:
        return m.batch(np.repeat(q, len(o), 0), np.tile(o, (len(q), 1)), gap).astype(kind).reshape(len(q), len(o))
    out = np.empty((len(q), len(o)), kind)
    if name not in ("erp", "l1", "abs"):
        for i, x in enumerate(q):
            out[i] = pairs_distance(name, [x] * len(o), list(o), gap)
        return out
    q, o = narrow(q, o, gap)
    wide = min(len(o), CELLS) or 1
    high = max(1, CELLS // wide)
    for lo in range(0, len(q), high):
        for at in range(0, len(o), wide):
            x, y = q[lo : lo + high], o[at : at + wide]
            if name == "erp" and x.shape[1] == y.shape[1] and x.dtype.kind == y.dtype.kind == "i" and isinstance(gap, int):
                out[lo : lo + high, at : at + wide] = _bounded(x, y, gap)
                continue
            if name == "erp":
                out[lo : lo + high, at : at + wide] = erp_cells([v[:, None] for v in x.T], list(np.ascontiguousarray(y.T)), (len(x), len(y)), gap, np.result_type(x, y))
                continue
            out[lo : lo + high, at : at + wide] = _sums(x, y)
    return out


def _sums(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Sums of the absolute differences of each two rows."""
    kind = np.result_type(x, y)
    part, spare = np.zeros((len(x), len(y)), kind), np.empty((len(x), len(y)), kind)
    for a, b in zip(x.T, np.ascontiguousarray(y.T), strict=True):
        np.subtract(a[:, None], b, out=spare)
        np.abs(spare, out=spare)
        part += spare
    return part


def _bounded(x: np.ndarray, y: np.ndarray, gap: int) -> np.ndarray:
    """ERP of each two rows of whole numbers. Where the diagonal costs no more than the difference of areas, it is the distance; the alignment table is filled for the others."""
    out = _sums(x, y)
    i, j = np.nonzero(out != np.abs(x.sum(1)[:, None] - y.sum(1)))
    if 2 * len(i) > out.size:
        return erp_cells([v[:, None] for v in x.T], list(np.ascontiguousarray(y.T)), out.shape, gap, out.dtype)
    if len(i):
        out[i, j] = erp_cells(list(np.ascontiguousarray(x.T)[:, i]), list(np.ascontiguousarray(y.T)[:, j]), i.shape, gap, out.dtype)
    return out


def _by_length(column: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(rows, matrix) for each length of an array column without nulls."""
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    size = np.asarray(column.value_lengths())
    for n in np.unique(size):
        at = np.flatnonzero(size == n)
        yield at, np.asarray(column.take(pa.array(at)).flatten()).reshape(len(at), n)


def small_ids(*frames: DataFrame) -> bool:
    """Whether the first column of each is of whole numbers."""
    return all(isinstance(f.schema[0].dataType, (T.LongType, T.IntegerType)) for f in frames)


def pairs(queries: DataFrame, objects: DataFrame, name: str, gap: float = 0) -> DataFrame:
    """(a_id, b_id, d) of each query (id, window) and each other object (id, window). The queries go to all tasks, so their bytes are to be bounded."""
    asked = queries.where(F.col(queries.columns[1]).isNotNull()).toArrow()
    ids, groups = np.asarray(asked.column(0)), list(_by_length(asked.column(1)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            own = np.asarray(batch.column(0))
            for at, o in _by_length(batch.column(1)):
                for rows, q in groups:
                    step = max(1, (1 << 18) // len(at))
                    for lo in range(0, len(rows), step):
                        a, b = ids[rows[lo : lo + step]], own[at]
                        d = table(name, q[lo : lo + step], o, gap)
                        keep = a[:, None] != b[None, :]
                        i, j = np.nonzero(keep)
                        yield pa.RecordBatch.from_arrays([pa.array(a[i]), pa.array(b[j]), pa.array(d[keep])], ["a_id", "b_id", "d"])

    spread = objects.where(F.col(objects.columns[1]).isNotNull()).repartition(objects.sparkSession.sparkContext.defaultParallelism * 4, objects.columns[0])
    return spread.mapInArrow(run, f"a_id long, b_id long, d {'long' if metric(name).integral else 'double'}")


#: Bytes of objects in a part of ``every_pair``.
PART = 16 << 20


def every_pair(objects: DataFrame, name: str, gap: float = 0) -> DataFrame:
    """(a_id, b_id, d) of each object (id, window) and each other one, in both directions, by a metric that is symmetric.

    Objects are dealt into parts of bounded bytes by their ids, and each two parts meet in one group, so neither the driver nor a task holds all of them; a
    distance between two parts is made once for both directions.
    """
    cores, (key, w) = objects.sparkSession.sparkContext.defaultParallelism, objects.columns[:2]
    rows = objects.select(F.col(key).cast("long").alias("id"), F.col(w).alias("w")).where("id is not null and w is not null")
    total = rows.agg(F.sum(8 * F.size("w") + 64)).first()[0] or 0
    parts = max(2, -(-total // PART))
    while parts * (parts + 1) // 2 < 8 * cores:  # groups enough for all cores
        parts += 1
    other = F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("other")
    dealt = rows.select("id", "w", F.pmod(F.xxhash64("id"), F.lit(parts)).cast("int").alias("part")).select("*", other)
    met = dealt.select((F.least("part", "other") * parts + F.greatest("part", "other")).alias("group"), (F.col("part") <= F.col("other")).alias("first"), "id", "w")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = pa.Table.from_batches(list(batches))
        if not held.num_rows:
            return
        lo, hi = divmod(held.column("group")[0].as_py(), parts)
        sides = [held.filter(held.column("first")), held if lo == hi else held.filter(pc.invert(held.column("first")))]
        (a_ids, a_groups), (b_ids, b_groups) = ((np.asarray(x.column("id")), list(_by_length(x.column("w")))) for x in sides)
        for at, o in b_groups:
            for rows, q in a_groups:
                for start in range(0, len(at), CELLS):
                    some = slice(start, start + CELLS)
                    step = max(1, (1 << 18) // len(at[some]))
                    for top in range(0, len(rows), step):
                        a, b = a_ids[rows[top : top + step]], b_ids[at[some]]
                        d = table(name, q[top : top + step], o[some], gap)
                        keep = a[:, None] != b[None, :]
                        i, j = np.nonzero(keep)
                        a, b, d = pa.array(a[i]), pa.array(b[j]), pa.array(d[keep])
                        yield pa.RecordBatch.from_arrays([a, b, d], ["a_id", "b_id", "d"])
                        if lo != hi:
                            yield pa.RecordBatch.from_arrays([b, a, d], ["a_id", "b_id", "d"])

    kind = "long" if metric(name).integral else "double"
    return met.repartition(4 * parts * (parts + 1), "group").groupBy("group").applyInArrow(run, f"a_id long, b_id long, d {kind}")


class Nearest:
    """The ``k`` nearest of each query among the objects met so far, by (d, id)."""

    def __init__(self, ids: np.ndarray, k: np.ndarray, kind: type, exclude_self: bool):
        self.ids, self.k, self.exclude_self = ids, k, exclude_self
        self.limit = np.full(len(ids), np.iinfo(np.int64).max if kind is np.int64 else np.inf, kind)
        self.held = (np.zeros(0, np.int64), np.zeros(0, kind), np.zeros(0, np.int64), np.zeros(0, np.int64))
        self.new: list[tuple[np.ndarray, ...]] = []

    def add(self, rows: np.ndarray, objects: np.ndarray, d: np.ndarray, at: np.ndarray | None = None) -> None:
        """Distances ``d`` of queries ``rows`` from objects of the given ids; ``at``: a place that goes with each."""
        ok = self.ids[rows][:, None] != objects[None, :] if self.exclude_self else np.ones(d.shape, bool)
        most = int(self.k[rows].max(initial=0)) + int(self.exclude_self)
        limit = self.limit[rows]
        if 0 < most < d.shape[1]:
            limit = np.minimum(limit, np.partition(d, most - 1, axis=1)[:, most - 1])
        i, j = np.nonzero(ok & (d <= limit[:, None]))
        self.new.append((rows[i], d[i, j], objects[j], at[i, j] if at is not None else np.zeros(len(i), np.int64)))
        if sum(len(x[0]) for x in self.new) > 1 << 20:
            self.settle()

    def settle(self) -> None:
        who, d, ids, at = (np.concatenate(x) for x in zip(self.held, *self.new, strict=True))
        order = np.lexsort((ids, d, who))
        who, d, ids, at = who[order], d[order], ids[order], at[order]
        rank = np.arange(len(who)) - np.searchsorted(who, who)
        keep = rank < self.k[who]
        last = rank == self.k[who] - 1
        self.limit[who[last]] = d[last]
        self.held, self.new = (who[keep], d[keep], ids[keep], at[keep]), []


def nearest(queries: DataFrame, objects: DataFrame, name: str, gap: float = 0, exclude_self: bool = True, hop: int | None = None) -> DataFrame:
    """(query_id, k, stream_id, d, at): of each task's objects (stream_id, w) the k nearest of each query (query_id, q, k), to be ranked once more over all tasks.

    With ``hop`` a query lies at the best of every ``hop``-th place of an object, ``at``. The queries go to all tasks, so their bytes are to be bounded.
    """
    asked = queries.where("q is not null").select("query_id", "q", F.col("k").cast("long").alias("k")).toArrow()
    ids, groups, k = np.asarray(asked.column(0)), list(_by_length(asked.column(1))), np.asarray(asked.column(2))
    kind = np.int64 if metric(name).integral else float

    def score(q: np.ndarray, o: np.ndarray) -> tuple[np.ndarray, np.ndarray | None]:
        if hop is None:
            return table(name, q, o, gap), None
        n, best, at = q.shape[1], None, np.zeros((len(q), len(o)), np.int64)
        for place in range(0, max(0, o.shape[1] - n) + 1, hop):
            d = table(name, q, o[:, place : place + n], gap)
            if best is None:
                best = d
            else:
                at[d < best] = place
                np.minimum(best, d, out=best)
        return best, at

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        near = Nearest(ids, k, kind, exclude_self)
        for batch in batches:
            own = np.asarray(batch.column(0))
            for at, o in _by_length(batch.column(1)):
                for rows, q in groups:
                    step = max(1, (1 << 20) // len(at))
                    for lo in range(0, len(rows), step):
                        near.add(rows[lo : lo + step], own[at], *score(q[lo : lo + step], o))
            near.settle()
        who, d, found, place = near.held
        for lo in range(0, len(who), 1 << 16):
            s = slice(lo, lo + (1 << 16))
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in (ids[who[s]], k[who[s]], found[s], d[s], place[s])], ["query_id", "k", "stream_id", "d", "at"])

    spread = objects.select("stream_id", "w").where("w is not null").repartition(objects.sparkSession.sparkContext.defaultParallelism, "stream_id")
    return spread.mapInArrow(run, f"query_id long, k long, stream_id long, d {'long' if kind is np.int64 else 'double'}, at long")
