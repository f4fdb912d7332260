"""Correctness and confidence of nodes: estimated, rolled up, audited, and their invariants."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import TreeConfig
from ..functions.distance import distance
from .model import TOP, Tree, ancestors, look_up


def roll_up(nodes: DataFrame, method: str = "paths") -> DataFrame:
    """``nodes`` with ``confidence`` from ``correctness``.

    A leaf's confidence is its correctness; an inner node's is its correctness times the mean of its sides' by their sizes.
    ``paths``: unrolled, this is for each node the mean over the leaves below, by their sizes, of the product of correctness on the way; one
    join to the leaves' ancestors, one product along each path, and one sum. ``levels``: bottom-up, a round for each level.
    ``balanced``: the first side stands for both.
    """
    if method == "paths":
        leaves = nodes.where("is_leaf").select(F.col("node_id").alias("leaf"), F.col("n").alias("leaf_n"))
        way = leaves.select("leaf", "leaf_n", F.explode(ancestors("leaf")).alias("node_id"))
        own = look_up(way, nodes.select("node_id", "correctness"), TOP)  # every leaf's path meets the topmost nodes
        paths = own.groupBy("leaf", "leaf_n").agg(F.array_sort(F.collect_list(F.struct((-F.col("node_id")).alias("up"), F.col("correctness").alias("e")))).alias("path"))
        grown = F.aggregate("path", F.array().cast("array<struct<up:bigint,p:double>>"), lambda done, x: F.concat(done, F.array(F.struct(x["up"].alias("up"), (x["e"] * F.coalesce(F.try_element_at(done, F.lit(-1))["p"], F.lit(1.0))).alias("p")))))
        sums = paths.select("leaf_n", F.explode(grown).alias("x")).groupBy((-F.col("x.up")).alias("node_id")).agg(F.sum(F.col("leaf_n") * F.col("x.p")).alias("s"), F.sum("leaf_n").alias("m"))
        fresh = sums.select("node_id", F.when(F.col("m") > 0, F.col("s") / F.when(F.col("m") > 0, F.col("m"))).alias("fresh"))
        return nodes.join(fresh, "node_id", "left").withColumn("confidence", F.coalesce("fresh", "correctness")).drop("fresh").select(nodes.columns)
    known = nodes.where("is_leaf").select("node_id", "n", F.col("correctness").alias("f"))
    done, top = known, nodes.agg(F.max("level")).first()[0]
    inner = nodes.where("not is_leaf").select("node_id", "level", "n", "correctness")
    low = nodes.agg(F.min("level")).first()[0]
    for level in range((top or 0) - 1, (low or 0) - 1, -1):
        up = F.call_function("shiftright", F.col("node_id"), F.lit(1))
        sides = done.groupBy(up.alias("node_id")).agg(F.sum(F.col("f") * F.col("n")).alias("s"), F.sum("n").alias("m"), F.min_by("f", "node_id").alias("f1"))
        z = F.col("f1") if method == "balanced" else F.when(F.col("m") > 0, F.col("s") / F.when(F.col("m") > 0, F.col("m"))).otherwise(F.col("f1"))
        row = inner.where(F.col("level") == level).join(sides, "node_id").select("node_id", "n", (F.col("correctness") * z).alias("f"))
        done = done.unionByName(row)
    return nodes.join(done.select("node_id", "f"), "node_id", "left").withColumn("confidence", F.coalesce("f", "correctness")).drop("f").select(nodes.columns)


def refresh(nodes: DataFrame, changed: DataFrame, method: str = "paths") -> DataFrame:
    """Confidence made anew for changed nodes and those above them; all others keep what is stored."""
    touched = changed.select(F.explode(ancestors("node_id")).alias("node_id")).distinct().withColumn("touched", F.lit(True))
    fresh = roll_up(nodes, method).select("node_id", F.col("confidence").alias("fresh"))
    out = nodes.join(touched, "node_id", "left").join(fresh, "node_id", "left")
    return out.withColumn("confidence", F.when(F.col("touched"), F.col("fresh")).otherwise(F.col("confidence"))).drop("touched", "fresh").select(nodes.columns)


def tree_confidence(nodes: DataFrame, root: int = 1) -> float:
    return nodes.where(F.col("node_id") == root).select("confidence").first()[0]


def partitioned_ok(tree: Tree, boundary: str = "strict", metric: str = "erp", gap: int = 0) -> DataFrame:
    """(node_id, stream_id, ok): whether each object's current window still belongs to the side it stands on. Costs two distances a row."""
    now = tree.objects.select("stream_id", "w_current")
    rows = look_up(tree.members.join(now, "stream_id"), tree.nodes.where("p1 is not null").select("node_id", "p1", "p2", "cut"), tree.height(), tree.width())
    psi = rows.withColumn("psi", distance("w_current", "p1", metric, gap) - F.coalesce(distance("w_current", "p2", metric, gap), F.lit(0)))
    other = F.col("psi") > (F.col("cut") if boundary == "strict" else -F.col("cut"))
    return psi.select("node_id", "stream_id", F.when(F.col("side") == 1, F.col("psi") <= F.col("cut")).otherwise(other).alias("ok"))


def routed_ok(ok: DataFrame, scope: str = "below") -> DataFrame:
    """(node_id, stream_id, ok): whether an object is right at a node and at all nodes of its route below it, or from the root on."""
    if scope == "root":
        whole = ok.groupBy("stream_id").agg(F.bool_and("ok").alias("all_ok"))
        return ok.join(whole, "stream_id").select("node_id", "stream_id", F.col("all_ok").alias("ok"))
    up = ok.select("stream_id", "ok", F.explode(ancestors("node_id")).alias("node_id"))
    return up.groupBy("node_id", "stream_id").agg(F.bool_and("ok").alias("ok"))


def audit(tree: Tree, boundary: str = "strict", scope: str = "below", metric: str = "erp", gap: int = 0) -> DataFrame:
    """(node_id, correctness, confidence): exact shares of right members, by distances of the current windows."""
    ok = partitioned_ok(tree, boundary, metric, gap)
    share = lambda df, name: df.groupBy("node_id").agg(F.avg(F.col("ok").cast("double")).alias(name))
    return share(ok, "correctness").join(share(routed_ok(ok, scope), "confidence"), "node_id")


def audit_as(tree: Tree, config: TreeConfig) -> DataFrame:
    """The audit that a configuration asks for by ``boundary``, ``scope``, ``metric`` and ``gap``."""
    return audit(tree, config.boundary, config.scope, config.metric, config.gap)


def above_correctness(nodes: DataFrame) -> DataFrame:
    """Nodes more confident than correct: there are none."""
    return nodes.where("confidence > correctness + 1e-12")


def above_sides(nodes: DataFrame) -> DataFrame:
    """Nodes more confident than the better of their sides: there are none."""
    best = nodes.groupBy(F.call_function("shiftright", F.col("node_id"), F.lit(1)).alias("node_id")).agg(F.max("confidence").alias("best"))
    return nodes.where("not is_leaf").join(best, "node_id").where("confidence > best + 1e-12")


def node_count_bounds(n: int, min_split: int) -> tuple[float, int]:
    """Least and largest number of nodes of a tree over n objects."""
    return max(1, 2 * n / (min_split - 1) - 1), max(1, n - 1)


def counts_within_bounds(nodes: DataFrame, n: int, min_split: int) -> bool:
    lo, hi = node_count_bounds(n, min_split)
    return math.floor(lo) <= nodes.count() <= hi
