"""Policies: when a tree is left alone, which part of it is rebuilt, and when all of it is."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import TreeConfig
from ..plans.store import Scratch
from .confidence import tree_confidence
from .model import Tree, ancestors
from .update import insert, observe_changes, rebuild, rebuild_all, reinsert


@dataclass(frozen=True)
class Decision:
    """What an update led to: ``act`` is defer, partial, full, eager or none; ``node_id`` and ``gain`` for partial rebuilds."""

    act: str
    confidence: float
    node_id: int | None = None
    gain: float = 0.0


def benefits(nodes: DataFrame, config: TreeConfig = TreeConfig(), changed: DataFrame | None = None) -> DataFrame:
    """(node_id, level, gain): what rebuilding a node promises, (1 - confidence) n, over nodes changed last (or all).

    The gain of a node is never below the sum of its sides', so with the root among them it always wins: it is left out unless asked for.
    """
    rows = nodes
    if changed is not None:
        touched = changed.select(F.explode(ancestors("node_id")).alias("node_id")).distinct()
        rows = nodes.join(touched, "node_id", "left_semi")
    gain = (1 - F.col("confidence")) * F.col("n")
    if config.benefit == "ratio":
        gain = gain / (2 * F.col("n") * F.greatest(F.lit(1), F.floor(F.log2(F.greatest(F.lit(2), F.col("n"))))))
    if config.exclude_root:
        rows = rows.where("node_id <> 1")
    if config.max_fraction < 1:
        whole = nodes.where("node_id = 1").select((F.col("n") * config.max_fraction).alias("limit_n"))
        rows = rows.crossJoin(F.broadcast(whole)).where("n <= limit_n")  # one number
    return rows.select("node_id", "level", gain.alias("gain")).where("gain > 0")


def best(nodes: DataFrame, config: TreeConfig, changed: DataFrame | None) -> tuple[int | None, float]:
    """The node of the largest gain, deeper ones first among equals: one row comes to the driver."""
    row = benefits(nodes, config, changed if config.candidates == "last_update" else None).agg(F.max(F.struct(F.round("gain", 9).alias("gain"), "level", (-F.col("node_id")).alias("up"))).alias("x")).first()["x"]
    return (None, 0.0) if row is None else (-row["up"], row["gain"])


def maintain(tree: Tree, changes: DataFrame, config: TreeConfig = TreeConfig()) -> tuple[Tree, Decision]:
    """One update: modified objects (op M) under the policy, then inserted ones (op I) with the guard on the root."""
    if config.granularity == "object" and config.policy in ("migrate", "threshold"):
        raise ValueError("a distributed update takes all its changes together: granularity 'object' is for trees in memory (kernels.maintain)")
    scratch = Scratch(changes.sparkSession, "maintain")
    changes = scratch.cut(changes)
    moved = changes.where("op = 'M'")
    act = Decision("none", 1.0)
    if config.policy == "frozen":
        news = moved.select("stream_id", "w_new")
        objects = tree.objects.join(news, "stream_id", "left").select("stream_id", "leaf_id", "w_indexed", F.coalesce("w_new", "w_current").alias("w_current"))
        tree = Tree(tree.nodes, tree.members, objects, tree.update_no + 1).cut(scratch)
    elif config.policy == "eager":
        tree, act = reinsert(tree, moved, config).cut(scratch), Decision("eager", 1.0)
    elif config.policy == "rebuild":
        tree, _ = observe_changes(tree, moved, config)
        tree, act = rebuild_all(tree, config), Decision("full", 1.0)
    else:
        tree, lost = observe_changes(tree, moved, config)
        tree, lost = tree.cut(scratch), scratch.cut(lost)
        now = tree_confidence(tree.nodes)
        if config.policy == "threshold" and now < config.conf_floor:
            tree, act = rebuild_all(tree, config), Decision("full", now)
        else:
            at, gain = best(tree.nodes, config, lost)
            if at is not None and (config.policy == "migrate" or gain >= config.benefit_floor):
                tree, act = rebuild(tree, at, config), Decision("partial", now, at, gain)
            else:
                act = Decision("defer", now)
    new = changes.where("op = 'I'")
    if new.limit(1).count():
        tree = insert(tree, new.select("stream_id", F.col("w_new").alias("w")), config)
        root = tree.nodes.where("node_id = 1").first()
        if root["correctness" if config.insert_guard == "correctness" else "confidence"] < config.conf_floor:
            tree, act = rebuild_all(tree, config), Decision("full", root["confidence"])
    return tree, act
