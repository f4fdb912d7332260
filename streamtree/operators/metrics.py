"""Cost and accuracy measures over answers, traces and trees. Distances are counted from the rows that were compared, not by counters that retries would raise twice."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .model import Tree, ancestors

PHASES = ("build", "select", "shift", "delta", "insert")


def accuracy(answers: DataFrame, truth: DataFrame) -> DataFrame:
    """(query_id, accuracy): the share of answers that are no farther than the true k-th neighbour, so that ties count as right."""
    last = truth.groupBy("query_id").agg(F.max("d").alias("dk"), F.count("*").alias("k"))
    hits = answers.join(last, "query_id").where("d <= dk").groupBy("query_id").agg(F.count("*").alias("hits"))
    return last.join(hits, "query_id", "left").select("query_id", F.least(F.lit(1.0), F.coalesce("hits", F.lit(0)) / F.col("k")).alias("accuracy"))


def mean_accuracy(answers: DataFrame, truth: DataFrame) -> float:
    return accuracy(answers, truth).agg(F.avg("accuracy")).first()[0]


def build_cost(tree: Tree, pairs: int | None = None) -> DataFrame:
    """(phase, distances) of building: two for each member row of nodes with pivots, and two for each candidate pair and member."""
    rows = tree.members.join(tree.nodes.where("p1 is not null").select("node_id", "n"), "node_id")
    tried = F.least(F.floor(F.col("n") / 2), F.lit(pairs)) if pairs is not None else F.floor(F.col("n") / 2)
    return rows.agg((F.count("*") * 2).alias("route"), F.sum(2 * tried).alias("select")).select(F.explode(F.map_from_arrays(F.array(F.lit("route"), F.lit("select")), F.array("route", "select"))).alias("phase", "distances"))


def ledger(trace: DataFrame) -> DataFrame:
    """(config, phase, distances): totals of each phase at the end of a replay."""
    last = trace.groupBy("config").agg(*[F.max(p).alias(p) for p in PHASES])
    return last.unpivot("config", list(PHASES), "phase", "distances")


def average_cost(trace: DataFrame) -> DataFrame:
    """(config, total, per_update, upkeep): distances spent on the tree, queries aside; ``upkeep`` leaves the first build out."""
    spent = sum((F.col(p) for p in PHASES[1:]), F.col(PHASES[0]))
    by = trace.withColumn("spent", spent).groupBy("config").agg(F.max("spent").alias("total"), F.min("spent").alias("first"), F.max("update_no").alias("updates"))
    return by.select("config", "total", (F.col("total") / F.greatest(F.lit(1), F.col("updates"))).alias("per_update"), ((F.col("total") - F.col("first")) / F.greatest(F.lit(1), F.col("updates"))).alias("upkeep"), "updates")


def cost_table(costs: DataFrame) -> DataFrame:
    """(policy, one column for each setting): the layout of a cost table. ``costs``: (policy, setting, per_update)."""
    return costs.groupBy("policy").pivot("setting").agg(F.round(F.first("per_update"), 1))


def cost_ratios(costs: DataFrame) -> DataFrame:
    """(setting, migrate_to_threshold, migrate_to_eager, threshold_to_eager)."""
    wide = costs.groupBy("setting").pivot("policy", ["migrate", "threshold", "eager", "frozen"]).agg(F.first("per_update"))
    return wide.select("setting", (F.col("migrate") / F.col("threshold")).alias("migrate_to_threshold"), (F.col("migrate") / F.col("eager")).alias("migrate_to_eager"), (F.col("threshold") / F.col("eager")).alias("threshold_to_eager"))


def pruning(leaves: DataFrame, tree: Tree) -> DataFrame:
    """(query_id, nodes, leaves, members, share): nodes that a search visits, leaves it opens, objects in them, and their share of all objects.

    ``leaves``: the (query_id, node_id) of ``knn.reached``. A visited node always has a side that is visited, so what is above the leaves is all there is.
    """
    total = tree.nodes.where("node_id = 1").select(F.col("n").alias("total"))
    opened = leaves.join(tree.nodes.select("node_id", "n"), "node_id")
    by = opened.groupBy("query_id").agg(F.count("*").alias("leaves"), F.sum("n").alias("members"))
    seen = leaves.select("query_id", F.explode(ancestors("node_id")).alias("node_id")).distinct().groupBy("query_id").agg(F.count("*").alias("nodes"))
    return by.join(seen, "query_id").crossJoin(F.broadcast(total)).select("query_id", "nodes", "leaves", "members", (F.col("members") / F.col("total")).alias("share"))  # one row


def bound_rate(trace: DataFrame) -> DataFrame:
    """(config, rate): how often the tree's confidence was no higher than the measured accuracy."""
    return trace.where("bound_ok >= 0").groupBy("config").agg(F.avg(F.col("bound_ok").cast("double")).alias("rate"))


def survival(trace: DataFrame, level: float = 0.8) -> DataFrame:
    """(config, updates): the first measured update with an accuracy below the level, null if there was none."""
    return trace.where("not isnan(accuracy)").groupBy("config").agg(F.min(F.when(F.col("accuracy") < level, F.col("update_no"))).alias("updates"))


def deferral(trace: DataFrame) -> DataFrame:
    """(config, rebuilds, mean_gap, longest_gap): updates between rebuilds."""
    by = Window.partitionBy("config").orderBy("update_no")
    steps = trace.withColumn("rebuilt", (F.col("full_rebuilds") + F.col("partial_rebuilds")) > F.lag(F.col("full_rebuilds") + F.col("partial_rebuilds"), 1, 0).over(by)).where("rebuilt")
    gaps = steps.withColumn("gap", F.col("update_no") - F.lag("update_no", 1, 0).over(by))
    return gaps.groupBy("config").agg(F.count("*").alias("rebuilds"), F.avg("gap").alias("mean_gap"), F.max("gap").alias("longest_gap"))


def calibration(members: DataFrame, width: float = 1.0, cap: float = 40.0) -> DataFrame:
    """(bin, rows, predicted, observed) from rows (alpha, p, crossed)."""
    rows = members.withColumn("bin", F.floor(F.least("alpha", F.lit(cap)) / width))
    return rows.groupBy("bin").agg(F.count("*").alias("rows"), F.avg("p").alias("predicted"), F.avg(F.col("crossed").cast("double")).alias("observed"))


def timed(run: Callable[[], object]) -> tuple[object, float]:
    began = time.perf_counter()
    out = run()
    return out, time.perf_counter() - began
