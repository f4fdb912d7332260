"""Nearest neighbours: exact, and over a tree in two passes without a loop over queries.

The first pass sends each query down to a leaf and lifts it to the lowest node with enough members; the k-th distance there
is a radius that the true neighbours can't exceed. The second pass goes down every side that the radius doesn't rule out. The
topmost levels go to the executors in a bounded broadcast, so both passes walk them at once, without joins.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..config import TreeConfig
from ..functions.distance import PROJECTED, area, distance, erp_projected, erp_sql, metric, window_struct
from ..plans.store import Scratch
from . import tiles
from .model import BROADCAST, Tree, ancestors, broadcast_levels, depth, is_ancestor, look_up

ANSWER = ("query_id", "rank", "stream_id", "d")


def _ranked(rows: DataFrame) -> DataFrame:
    """The k nearest of each query by (d, stream_id), the limit within groups working before the shuffle."""
    by = Window.partitionBy("query_id").orderBy("d", "stream_id")
    most = rows.where("d is not null").withColumn("rank", F.row_number().over(by))
    return most.where(F.col("rank") <= F.col("k")).select(*ANSWER)


#: Bytes of queries that may be broadcast at once.
BLOCK_BYTES = 32 << 20


def _array_bytes(queries: DataFrame) -> tuple[int, int]:
    """(bytes, rows) of a table with arrays, by their lengths."""
    size = sum((8 * F.size(c) for c, t in queries.dtypes if t.startswith("array")), F.lit(64))
    total, n = queries.agg(F.sum(size), F.count("*")).first()
    return total or 0, n


def against_all(queries: DataFrame, objects: DataFrame, query_id: str = "query_id") -> DataFrame:
    """Each query beside each object. Queries of up to BLOCK_BYTES are broadcast; more are dealt into blocks that every object visits once.

    The bytes are measured first, by the lengths of the queries' arrays. A block's objects are dealt out over salts, and its queries copied to each, so that
    no key holds all objects.
    """
    total, n = _array_bytes(queries)
    if total <= BLOCK_BYTES:
        return objects.join(F.broadcast(queries), F.lit(True))
    blocks = min(n, -(-total // BLOCK_BYTES))
    salts = 64
    dealt = queries.withColumns({"block": F.pmod(F.xxhash64(query_id), F.lit(blocks)), "salt": F.explode(F.sequence(F.lit(0), F.lit(salts - 1)))})
    every = objects.withColumns({"salt": F.pmod(F.xxhash64(*objects.columns[:1]), F.lit(salts)).cast("int"), "block": F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long")))})
    return every.join(dealt, ["block", "salt"]).drop("block", "salt")


def all_pairs(queries: DataFrame, objects: DataFrame, config: TreeConfig = TreeConfig()) -> DataFrame:
    """(a_id, b_id, d) of each query (stream_id, w) and each other object (stream_id, w)."""
    if tiles.small_ids(queries, objects) and _array_bytes(queries)[0] <= BLOCK_BYTES:
        return tiles.pairs(queries, objects, config.metric, config.gap)
    both = against_all(queries.select(F.col("stream_id").alias("a_id"), F.col("w").alias("a")), objects.select(F.col("stream_id").alias("b_id"), F.col("w").alias("b")), "a_id")
    return both.where("a_id <> b_id").select("a_id", "b_id", distance("a", "b", config.metric, config.gap).alias("d"))


def every_pair(objects: DataFrame, config: TreeConfig = TreeConfig()) -> DataFrame:
    """``all_pairs`` of all objects (stream_id, w) as queries: each of them beside each other one."""
    if tiles.small_ids(objects) and metric(config.metric).integral:
        return tiles.every_pair(objects.select("stream_id", "w"), config.metric, config.gap)
    return all_pairs(objects, objects, config)


def all_pairs_sql(queries: DataFrame, objects: DataFrame, gap: int = 0) -> DataFrame:
    """``all_pairs`` for ERP in SQL alone. Windows of one length, up to PROJECTED whole numbers small enough for doubles, are aligned by compiled projections, copies of a window once; all others by the fold."""
    scratch = Scratch(queries.sparkSession, "sql_pairs")
    first = F.min("stream_id").over(Window.partitionBy("w"))
    q, o = (scratch.cut(rows.select("stream_id", "w", first.alias("like"))) for rows in (queries, objects))
    size = F.struct(F.min(F.size("w")).alias("least"), F.max(F.size("w")).alias("most"), F.count_if(F.col("stream_id").isNull() | F.col("w").isNull() | F.exists("w", lambda v: v.isNull())).alias("bad"), F.max(F.expr(f"aggregate(w, 0D, (s, v) -> s + abs(cast(v as double) - {gap}))")).alias("total"), F.count("*").alias("n"))
    found = [rows.agg(size.alias("x")).first()["x"] for rows in (q, o)]
    n = found[0]["most"] or 0
    fits = all(x["n"] and not x["bad"] and x["least"] == x["most"] == n and x["total"] < 2**49 for x in found)
    if not fits or not 1 <= n <= PROJECTED:
        both = against_all(q.select(F.col("stream_id").alias("a_id"), F.col("w").alias("a")), o.select(F.col("stream_id").alias("b_id"), F.col("w").alias("b")), "a_id")
        return both.where("a_id <> b_id").select("a_id", "b_id", F.expr(erp_sql("a", "b", gap)).alias("d"))
    spark = queries.sparkSession
    own = lambda rows: rows.where("stream_id = like")
    y = own(o).select(window_struct("stream_id", "w", n, gap).alias("y")).repartition(4 * spark.sparkContext.defaultParallelism)  # a row costs many distances
    x = own(q).select(window_struct("stream_id", "w", n, gap).alias("x"))
    d = erp_projected(y.join(F.broadcast(x) if found[0]["n"] * 8 * n <= BLOCK_BYTES else x, F.lit(True)), n).withColumnsRenamed({"a_id": "a_like", "b_id": "b_like"})
    for side, rows, known in (("a", q, found[0]), ("b", o, found[1])):
        ids = rows.select(F.col("stream_id").alias(f"{side}_id"), F.col("like").alias(f"{side}_like"))
        d = d.join(F.broadcast(ids) if known["n"] * 16 <= BLOCK_BYTES else ids, f"{side}_like")
    return d.where("a_id <> b_id").select("a_id", "b_id", "d")


def exact(queries: DataFrame, objects: DataFrame, config: TreeConfig = TreeConfig(), exclude_self: bool = True) -> DataFrame:
    """(query_id, rank, stream_id, d) by comparing each query (query_id, q, k) with each object (stream_id, w).

    A stated set of queries against all objects, in blocks. Queries of up to BLOCK_BYTES are compared by tables of distances, whose nearest alone are shuffled.
    """
    queries, objects = queries.select("query_id", "q", "k"), objects.select("stream_id", "w")
    if tiles.small_ids(queries, objects) and _array_bytes(queries)[0] <= BLOCK_BYTES:
        return _ranked(tiles.nearest(queries, objects, config.metric, config.gap, exclude_self))
    pairs = against_all(queries, objects)
    if exclude_self:
        pairs = pairs.where("query_id <> stream_id")
    return _ranked(pairs.select("query_id", "k", "stream_id", distance("q", "w", config.metric, config.gap).alias("d")))


def within(queries: DataFrame, objects: DataFrame, r: int, config: TreeConfig = TreeConfig(), exclude_self: bool = True) -> DataFrame:
    """(query_id, stream_id, d) of all objects within ``r``: where the metric has the area bound, a join of neighbouring area bins comes first.

    Windows whose areas differ by more than ``r`` can't be within it (equal lengths), and these differ by a bin or less.
    """
    q = queries.select("query_id", "q", F.expr("aggregate(q, cast(0 as bigint), (s, x) -> s + x)").alias("qa"))
    o = objects.select("stream_id", "w", F.expr("aggregate(w, cast(0 as bigint), (s, x) -> s + x)").alias("wa"))
    wide = max(1, int(r))
    other = (F.col("query_id") != F.col("stream_id")) if exclude_self else F.lit(True)
    if metric(config.metric).area_bound and config.gap == 0:
        bins = q.withColumn("bin", F.explode(F.expr(f"sequence(floor((qa - {wide}) / {wide}), floor((qa + {wide}) / {wide}))")))
        pairs = o.withColumn("bin", F.floor(F.col("wa") / wide)).join(bins, "bin").where(other & (F.abs(F.col("qa") - F.col("wa")) <= r))
    else:
        pairs = against_all(q, o).where(other)
    return pairs.select("query_id", "stream_id", distance("q", "w", config.metric, config.gap).alias("d")).where(F.col("d") <= r)


def copies(objects: DataFrame, gap: int = 0) -> DataFrame:
    """(query_id, stream_id): every object at ERP distance zero from one of a smaller id, with the smallest such id.

    Distance zero means the same values in the same order but for gap values, so classes are found by digest and no pair is made.
    """
    solid = F.filter("w", lambda x: x != gap)
    rows = objects.select("stream_id", F.sha2(F.array_join(solid.cast("array<string>"), ","), 256).alias("digest"))
    firsts = rows.groupBy("digest").agg(F.min("stream_id").alias("query_id"), F.count("*").alias("n")).where("n > 1").drop("n")
    return rows.join(firsts, "digest").where("query_id < stream_id").select("query_id", "stream_id")


class _Top:
    """The topmost nodes as arrays: those of ids below ``limit``, whose number and bytes ``broadcast_levels`` bounds."""

    def __init__(self, nodes: DataFrame, limit: int, config: TreeConfig):
        rows = nodes.where(F.col("node_id") < limit).toArrow().sort_by("node_id")
        self.ids = np.asarray(rows["node_id"], np.int64)
        self.limit, self.name, self.gap = limit, config.metric, config.gap
        self.n = np.asarray(rows["n"], np.int64)
        self.leaf, self.cut, self.drift = np.asarray(rows["is_leaf"]).astype(bool), np.asarray(rows["cut"].fill_null(0)), np.asarray(rows["drift"].fill_null(0))
        self.pivots = [rows[p].to_pylist() for p in ("p1", "p2")]
        self.parts = np.array([1 if p is None else 2 for p in self.pivots[1]], np.int64)
        length = max((len(p) for p in self.pivots[0] if p is not None), default=0)
        self.pivots = [np.array([[0] * length if x is None else x for x in p], np.int64).reshape(len(p), length) for p in self.pivots]

    def row(self, at: np.ndarray) -> np.ndarray:
        """Rows of nodes; -1 where there is none."""
        near = np.minimum(np.searchsorted(self.ids, at), len(self.ids) - 1)
        return np.where(self.ids[near] == at, near, -1)

    def above(self, at: np.ndarray) -> np.ndarray:
        """Which rows are given nodes or above one."""
        out = np.zeros(len(self.ids), bool)
        while len(at):
            row = self.row(at)
            out[row[row >= 0]] = True
            at = np.unique(at[at > 1] >> 1)
        return out

    def psi(self, q: np.ndarray, who: np.ndarray, row: np.ndarray) -> np.ndarray:
        """Difference of pivot distances of queries ``who`` at nodes ``row``; of balls the one distance."""
        out = np.zeros(len(who), np.int64 if metric(self.name).integral else float)
        for lo in range(0, len(who), 1 << 14):
            at = slice(lo, lo + (1 << 14))
            x, two = q[who[at]], self.parts[row[at]] == 2
            d = metric(self.name).batch(x, self.pivots[0][row[at]], self.gap)
            if two.any():
                d[two] -= metric(self.name).batch(x[two], self.pivots[1][row[at]][two], self.gap)
            out[at] = d
        return out

    def walk(self, q: np.ndarray, r: np.ndarray | None, within: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """(query, node) of the leaves that are reached, and of the nodes below these levels that are to be visited. ``within``: the rows of nodes that are walked."""
        who, at = np.arange(len(q)), np.ones(len(q), np.int64)
        done: list[tuple[np.ndarray, np.ndarray]] = [(who[:0], at[:0])]
        while len(at):
            out = at >= self.limit
            done.append((who[out], at[out]))
            row = np.where(out, -1, self.row(at))
            ok = row >= 0 if within is None else (row >= 0) & within[row]
            who, at, row = (x[ok] for x in (who, at, row))
            end = self.leaf[row]
            done.append((who[end], at[end]))
            who, at, row = (x[~end] for x in (who, at, row))
            psi, cut = self.psi(q, who, row), self.cut[row]
            if r is None:
                first = psi <= cut
                second = ~first
            else:
                wide = np.where(r[who] >= 2**61, r[who], self.parts[row] * (r[who] + self.drift[row]))
                first, second = psi <= cut + wide, psi > cut - wide
            who, at = np.r_[who[first], who[second]], np.r_[2 * at[first], 2 * at[second] + 1]
        return tuple(np.concatenate([x[k] for x in done]) for k in (0, 1))


def _walk(queries: DataFrame, tree: Tree, config: TreeConfig, scratch: Scratch, drift: DataFrame | None = None) -> DataFrame:
    """``queries`` (query_id, q, k, and r if sides are pruned by a radius) beside each leaf that they come to, as node_id. Null queries come nowhere.

    The topmost levels are walked in one pass over the queries; deeper ones are joined one at a time, where the tree has any.
    """
    limit = 1 << broadcast_levels(tree.width())
    nodes = tree.nodes.select("node_id", "p1", "p2", "cut", "is_leaf", "n")
    nodes = nodes.join(drift, "node_id", "left") if drift is not None else nodes.withColumn("drift", F.lit(0).cast("long"))
    top, pruned = _Top(nodes, limit, config), "r" in queries.columns
    # few queries meet many nodes each, so they are spread over all cores, whatever their bytes
    rows = queries.where("q is not null").repartition(queries.sparkSession.sparkContext.defaultParallelism, "query_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                part = batch.slice(lo, 256)
                size = np.asarray(part.column("q").value_lengths())
                for n in np.unique(size):
                    own = part.filter(pa.array(size == n))
                    q = np.asarray(own.column("q").flatten()).reshape(own.num_rows, n)
                    who, at = top.walk(q, np.asarray(own.column("r")) if pruned else None)
                    yield pa.RecordBatch.from_arrays([*own.take(pa.array(who)).columns, pa.array(at)], [*own.schema.names, "node_id"])

    reached = rows.mapInArrow(run, T.StructType([*rows.schema.fields, T.StructField("node_id", T.LongType())]))
    if 1 << tree.height() < limit:
        return reached
    reached = scratch.cut(reached)
    done, here = reached.where(F.col("node_id") < limit), reached.where(F.col("node_id") >= limit)
    first, second = (distance("q", p, config.metric, config.gap) for p in ("p1", "p2"))
    wide = F.when(F.col("r") >= 2**61, F.col("r")).otherwise(F.when(F.col("p2").isNull(), 1).otherwise(2) * (F.col("r") + F.coalesce("drift", F.lit(0)))) if pruned else F.lit(0)
    for _ in range(limit.bit_length() - 1, tree.height() + 1):
        now = here.join(nodes.drop("n").where(F.col("node_id") >= limit), "node_id")
        now = scratch.cut(now.withColumns({"psi": first - F.coalesce(second, F.lit(0)), "wide": wide}).drop("p1", "p2"))  # balls have one pivot
        done = done.unionByName(now.where("is_leaf").select(reached.columns))
        left = F.when(F.col("psi") <= F.col("cut") + F.col("wide"), F.col("node_id") * 2)
        right = F.when(F.col("psi") > F.col("cut") - F.col("wide"), F.col("node_id") * 2 + 1)
        here = now.where("not is_leaf").select(*queries.columns, F.explode(F.array_compact(F.array(left, right))).alias("node_id"))
    return done


def descend(queries: DataFrame, tree: Tree, config: TreeConfig, scratch: Scratch) -> DataFrame:
    """(query_id, q, k, leaf): the leaf that each query belongs to."""
    return _walk(queries.select("query_id", "q", "k"), tree, config, scratch).withColumnRenamed("node_id", "leaf")


def _score(at: DataFrame, tree: Tree, config: TreeConfig, exclude_self: bool) -> DataFrame:
    """(query_id, k, stream_id, d) of the objects of the leaves given by (query_id, q, k, node_id)."""
    objects, on = tree.objects.select(F.col("leaf_id").alias("node_id"), "stream_id", "w_current"), F.lit(True)
    if "r" in at.columns and metric(config.metric).area_bound and config.gap == 0:
        at, objects = at.withColumn("qa", area("q")), objects.withColumn("wa", area("w_current"))  # once a row, before rows meet
        on = F.abs(F.col("qa") - F.col("wa")) <= F.col("r")
    rows = at.join(objects, "node_id").where(on)
    if exclude_self:
        rows = rows.where("query_id <> stream_id")
    return rows.select("query_id", "k", "stream_id", distance("q", "w_current", config.metric, config.gap).alias("d"))


def _seeds(queries: DataFrame, tree: Tree, config: TreeConfig, scratch: Scratch, exclude_self: bool) -> DataFrame:
    """The k nearest of each query among the objects below the lowest node on its way that has enough of them."""
    leaf = descend(queries, tree, config, scratch)
    up = look_up(leaf.select("query_id", "q", "k", F.explode(ancestors("leaf")).alias("node_id")), tree.nodes.select("node_id", "n"), tree.height())
    enough = up.where((F.col("n") > F.col("k")) | (F.col("node_id") == 1))  # one more than k, as the query may be a member
    start = enough.groupBy("query_id").agg(F.max("node_id").alias("node_id"), F.first("q").alias("q"), F.first("k").alias("k"))
    leaves = tree.nodes.where("is_leaf").select(F.col("node_id").alias("leaf"), F.explode(ancestors("node_id")).alias("node_id"))
    return _ranked(_score(start.join(leaves, "node_id").select("query_id", "q", "k", F.col("leaf").alias("node_id")), tree, config, exclude_self))


def _drift(tree: Tree, config: TreeConfig, scratch: Scratch) -> DataFrame:
    """(node_id, drift): how far the members of a node have moved at most since they were routed."""
    moved = tree.objects.where("w_indexed <> w_current").select("leaf_id", distance("w_indexed", "w_current", config.metric, config.gap).alias("drift"))
    most = moved.groupBy("leaf_id").agg(F.max("drift").alias("drift"))  # of each leaf first, then of all above it
    return scratch.cut(most.select(F.explode(ancestors("leaf_id")).alias("node_id"), "drift").groupBy("node_id").agg(F.max("drift").alias("drift")))


#: Queries that are walked down at once.
WALKED = 4096


def _in_memory(queries: DataFrame, tree: Tree, config: TreeConfig, mode: str, exclude_self: bool) -> DataFrame | None:
    """``tree_knn`` where the queries and the nodes both stay within their bounds in bytes, else None.

    Both go to the tasks that hold the objects, by neighbouring leaves: a task walks all queries down to its own leaves, so neither queries nor the leaves
    that they reach are shuffled, and the nearest alone leave it.
    """
    whole = (T.LongType, T.IntegerType)
    if not (isinstance(queries.schema["query_id"].dataType, whole) and isinstance(tree.objects.schema["stream_id"].dataType, whole)):
        return None
    if not metric(config.metric).integral or _array_bytes(queries.select("query_id", "q", "k"))[0] > BLOCK_BYTES or tree.nodes.count() * tree.width() > BROADCAST:
        return None
    asked = queries.where("q is not null").select("query_id", "q", F.col("k").cast("long").alias("k")).toArrow()
    groups = list(tiles._by_length(asked.column(1)))
    if len(groups) != 1 or groups[0][1].dtype.kind != "i":
        return None
    spark, q = queries.sparkSession, groups[0][1]
    ids, k = np.asarray(asked.column(0)), np.asarray(asked.column(2))
    nodes = tree.nodes.select("node_id", "p1", "p2", "cut", "is_leaf", "n")
    nodes = nodes.join(_drift(tree, config, Scratch(spark, "knn")), "node_id", "left") if mode == "safe" else nodes.withColumn("drift", F.lit(0).cast("long"))
    top = _Top(nodes, 1 << (tree.height() + 1), config)
    deepest, area_bound = tree.height(), metric(config.metric).area_bound and config.gap == 0 and q.shape[1] * q.size > 0
    # by the place of a leaf from the left, so that a task has whole sub-trees; a leaf's objects are together
    left = F.call_function("shiftleft", F.col("leaf_id"), (F.lit(deepest) - depth("leaf_id")).cast("int"))
    objects = tree.objects.select("stream_id", "leaf_id", "w_current").repartitionByRange(spark.sparkContext.defaultParallelism * 4, left).sortWithinPartitions(left)

    def scored(r: np.ndarray | None, start: np.ndarray | None) -> DataFrame:
        """Of each task's objects the nearest of each query: below the node ``start`` of its own, or in the leaves that radius ``r`` reaches."""
        held = None if start is None else {int(n): np.flatnonzero(start == n) for n in np.unique(start)}

        def meet(leaf: np.ndarray, lo: int) -> tuple[np.ndarray, np.ndarray]:
            if r is not None:
                who, at = top.walk(q[lo : lo + WALKED], r[lo : lo + WALKED], top.above(leaf))
                order = np.argsort(at, kind="stable")
                return who[order] + lo, at[order]
            found = [(rows, n) for n in leaf.tolist() for i in range(n.bit_length()) if (rows := held.get(n >> i)) is not None]
            return np.concatenate([np.zeros(0, np.int64), *[x for x, _ in found]]), np.repeat([n for _, n in found], [len(x) for x, _ in found]).astype(np.int64)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            near = tiles.Nearest(ids, k, np.int64, exclude_self)
            if r is not None:
                near.limit = r.copy()
            for batch in batches:
                own, leaf, w = np.asarray(batch.column(0)), np.asarray(batch.column(1)), np.asarray(batch.column(2).flatten()).reshape(batch.num_rows, -1)
                order = np.argsort(leaf, kind="stable")
                own, leaf, w = own[order], leaf[order], w[order]
                leaves, first = np.unique(leaf, return_index=True)
                last = np.append(first[1:], len(leaf))
                for lo in range(0, len(q) if r is not None else 1, WALKED):
                    who, at = meet(leaves, lo)
                    heads = np.flatnonzero(np.r_[True, at[1:] != at[:-1]]) if len(at) else np.zeros(0, int)
                    for head, end in zip(heads.tolist(), [*heads[1:].tolist(), len(at)], strict=False):
                        i = np.searchsorted(leaves, at[head])
                        rows, some = who[head:end], slice(first[i], last[i])
                        if r is not None and area_bound:
                            qa, wa = q[rows].sum(1), w[some].sum(1)
                            rows = rows[(qa <= wa.max() + near.limit[rows]) & (qa >= wa.min() - near.limit[rows])]
                        step = max(1, (1 << 20) // (last[i] - first[i]))
                        for at_once in range(0, len(rows), step):
                            part = rows[at_once : at_once + step]
                            near.add(part, own[some], tiles.table(config.metric, q[part], w[some], config.gap))
                near.settle()
            who, d, found, _ = near.held
            for lo in range(0, len(who), 1 << 16):
                s = slice(lo, lo + (1 << 16))
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in (ids[who[s]], k[who[s]], found[s], d[s])], ["query_id", "k", "stream_id", "d"])

        return objects.mapInArrow(run, "query_id long, k long, stream_id long, d long")

    def starts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """The lowest node on the way of each query that has more than k objects: one more, as the query may be a member."""
        for batch in batches:
            for lo in np.asarray(batch.column(0)).tolist():
                some = slice(lo, lo + WALKED)
                who, at = top.walk(q[some], None)
                low = np.empty(len(who), np.int64)
                low[who] = at
                row = top.row(low)
                while (up := (top.n[row] <= k[some]) & (low > 1)).any():
                    low[up] >>= 1
                    row = top.row(low)
                yield pa.RecordBatch.from_arrays([pa.array(np.arange(lo, lo + len(low))), pa.array(low)], ["i", "start"])

    if not len(q):
        return spark.createDataFrame([], "query_id long, rank int, stream_id long, d long")
    blocks = spark.createDataFrame([(x,) for x in range(0, len(q), WALKED)], "lo long").repartition(-(-len(q) // WALKED))
    got = blocks.mapInArrow(starts, "i long, start long").toArrow()
    start = np.empty(len(q), np.int64)
    start[np.asarray(got["i"])] = np.asarray(got["start"])
    seeds = _ranked(scored(None, start))
    if mode == "descend":
        return seeds
    radius = seeds.groupBy("query_id").agg(F.max("d").alias("r"), F.count("*").alias("m")).toArrow()
    # fewer than k seeds (of less than k objects): nothing may be ruled out
    order = np.argsort(np.asarray(radius["query_id"]))
    known, far, m = (np.asarray(radius[c])[order] for c in ("query_id", "r", "m"))
    r = np.full(len(q), 2**61, np.int64)
    if len(known):
        i = np.minimum(np.searchsorted(known, ids), len(known) - 1)
        ok = (known[i] == ids) & (m[i] >= k)
        r[ok] = far[i[ok]]
    return _ranked(scored(r, None))


def reached(queries: DataFrame, tree: Tree, config: TreeConfig = TreeConfig(), mode: str = "pruned", exclude_self: bool = True) -> DataFrame:
    """(query_id, q, k, r, node_id): the leaves that a search opens, and the radius it has from its first pass."""
    scratch = Scratch(queries.sparkSession, "knn")
    drift = _drift(tree, config, scratch) if mode == "safe" else None
    radius = _seeds(queries, tree, config, scratch, exclude_self).groupBy("query_id").agg(F.max("d").alias("r"), F.count("*").alias("m"))
    # fewer than k seeds (of less than k objects): nothing may be ruled out
    here = queries.select("query_id", "q", "k").join(radius, "query_id", "left").select("query_id", "q", "k", F.when(F.col("m") >= F.col("k"), F.col("r")).otherwise(F.lit(2**62)).alias("r"))
    return _walk(here, tree, config, scratch, drift)


def tree_knn(queries: DataFrame, tree: Tree, config: TreeConfig = TreeConfig(), mode: str = "pruned", exclude_self: bool = True) -> DataFrame:
    """(query_id, rank, stream_id, d) over a tree. A null query has no neighbours.

    ``descend`` answers from the first pass alone. ``pruned`` is exact on a fresh tree. ``safe`` widens the radius at each node by how far its
    members have drifted since they were routed, and is exact on any tree.
    """
    if (near := _in_memory(queries, tree, config, mode, exclude_self)) is not None:
        return near
    if mode == "descend":
        return _seeds(queries, tree, config, Scratch(queries.sparkSession, "knn"), exclude_self)
    return _ranked(_score(reached(queries, tree, config, mode, exclude_self), tree, config, exclude_self))


def with_guarantee(answers: DataFrame, queries: DataFrame, tree: Tree, config: TreeConfig = TreeConfig()) -> DataFrame:
    """``answers`` with the tree's confidence and the product of correctness on the query's own route."""
    scratch = Scratch(answers.sparkSession, "guarantee")
    leaf = descend(queries, tree, config, scratch)
    way = look_up(leaf.select("query_id", F.explode(ancestors("leaf")).alias("node_id")), tree.nodes.select("node_id", "correctness"), tree.height())
    own = way.groupBy("query_id").agg(F.product("correctness").alias("route_confidence"))
    root = tree.nodes.where("node_id = 1").select("confidence")
    return answers.join(own, "query_id").crossJoin(F.broadcast(root))  # one row


def self_join(tree: Tree, k: int, config: TreeConfig = TreeConfig(), mode: str = "pruned") -> DataFrame:
    """The k nearest of every object."""
    queries = tree.objects.select(F.col("stream_id").alias("query_id"), F.col("w_current").alias("q"), F.lit(k).alias("k"))
    return tree_knn(queries, tree, config, mode)


def answer(tree: Tree, queries: DataFrame, config: TreeConfig = TreeConfig(), mode: str = "pruned") -> tuple[DataFrame, Tree]:
    """Answers with their guarantee; a tree below the confidence asked for is rebuilt first."""
    from .confidence import tree_confidence
    from .update import rebuild_all

    if tree_confidence(tree.nodes) < config.conf_floor:
        tree = rebuild_all(tree, config)
    return with_guarantee(tree_knn(queries, tree, config, mode), queries, tree, config), tree


def best_sub_windows(queries: DataFrame, objects: DataFrame, k: int, config: TreeConfig = TreeConfig(), hop: int = 1) -> DataFrame:
    """Queries shorter than the windows: (query_id, rank, stream_id, d, at), by the best place in each window."""
    by = Window.partitionBy("query_id").orderBy("d", "stream_id")
    queries, objects = queries.select("query_id", "q"), objects.select("stream_id", "w")
    if tiles.small_ids(queries, objects) and _array_bytes(queries)[0] <= BLOCK_BYTES:
        one = tiles.nearest(queries.withColumn("k", F.lit(k)), objects, config.metric, config.gap, False, hop).withColumn("at", F.col("at").cast("int"))
        return one.withColumn("rank", F.row_number().over(by)).where("rank <= k").select("query_id", "rank", "stream_id", "d", "at")
    pairs = against_all(queries, objects)
    parts = pairs.withColumn("at", F.explode(F.expr(f"sequence(0, greatest(0, size(w) - size(q)), {hop})"))).select("query_id", "q", "stream_id", "at", F.expr("slice(w, at + 1, size(q))").alias("part"))
    scored = parts.select("query_id", "stream_id", "at", distance("q", "part", config.metric, config.gap).alias("d"))
    one = scored.groupBy("query_id", "stream_id").agg(F.min(F.struct("d", "at")).alias("x")).select("query_id", "stream_id", F.lit(k).alias("k"), "x.d", "x.at")
    return one.withColumn("rank", F.row_number().over(by)).where("rank <= k").select("query_id", "rank", "stream_id", "d", "at")


def parents(nodes: DataFrame) -> DataFrame:
    """(node_id, above): every pair of a node and one strictly above it, by path prefixes and not by comparing all."""
    return nodes.select("node_id", F.explode(ancestors("node_id")).alias("above")).where(is_ancestor("above", "node_id"))
