"""Upkeep of a tree: observed changes, inserts, deletes, rebuilt sub-trees. Each returns a new version of the tables."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import TreeConfig
from ..functions.distance import distance
from ..functions.migration import cannot_cross, displacement, p_cross
from ..plans.store import Scratch
from .build import SUBTREE, _finish, construct, shifted, subtree_rows
from .confidence import refresh, roll_up
from .kernels import LocalTree, Node
from .model import NODES, Tree, look_up, under


def change_sizes(changes: DataFrame, config: TreeConfig) -> DataFrame:
    """(stream_id, delta): one distance for each change. Bounds come first: equal windows cost none."""
    moved = changes.where("w_old is not null and w_new is not null").where("w_old <> w_new")
    return moved.select("stream_id", distance("w_old", "w_new", config.metric, config.gap).alias("delta"))


def losses(tree: Tree, sizes: DataFrame, config: TreeConfig) -> DataFrame:
    """(node_id, loss): the summed chance, over a node's changed members, of having crossed.

    Pivot distances are the cached ones; the sum is made in each task first, so the root, which every change meets, is no hot key.
    """
    rows = look_up(sizes.join(tree.members, "stream_id"), tree.nodes.where("p1 is not null").select("node_id", "cut"), tree.height())
    if config.rule == "ball":  # the boundary is a distance from one pivot, and a change moves that by its own size at most
        half = F.col("delta") / 2
        alpha, certain = displacement(half, "d1", "cut", 0, "plain"), cannot_cross(half, "d1", "cut", 0)
    else:
        alpha, certain = displacement("delta", "d1", "d2", "cut", config.form), cannot_cross("delta", "d1", "d2", "cut")
    return rows.groupBy("node_id").agg(F.sum(p_cross(alpha, config, certain if config.safe else None)).alias("loss"))


def observe_changes(tree: Tree, changes: DataFrame, config: TreeConfig = TreeConfig()) -> tuple[Tree, DataFrame]:
    """The tree after all changes (stream_id, w_old, w_new) of one update, and the nodes (node_id, loss) that lost correctness.

    Objects stay where they are. With ``reference="indexed"`` a change is measured from the window that the object was routed by, and its
    loss replaces the one counted before.
    """
    update_no = tree.update_no + 1
    news = changes.select("stream_id", "w_old", "w_new")
    if config.reference == "indexed":
        both = news.join(tree.objects, "stream_id")
        now = losses(tree, change_sizes(both.select("stream_id", F.col("w_indexed").alias("w_old"), "w_new"), config), config)
        then = losses(tree, change_sizes(both.select("stream_id", F.col("w_indexed").alias("w_old"), F.col("w_current").alias("w_new")), config), config)
        lost = now.unionByName(then.withColumn("loss", -F.col("loss"))).groupBy("node_id").agg(F.sum("loss").alias("loss"))
    else:
        lost = losses(tree, change_sizes(news, config), config)
    lost = lost.where("loss <> 0")
    after = tree.nodes.join(lost, "node_id", "left")
    fell = F.least(F.lit(1.0), F.greatest(F.lit(0.0), F.col("correctness") - F.col("loss") / F.col("n")))
    nodes = after.withColumns({"correctness": F.when(F.col("loss").isNull(), F.col("correctness")).otherwise(fell), "changed_at": F.when(F.col("loss").isNull(), F.col("changed_at")).otherwise(update_no)}).drop("loss").select(tree.nodes.columns)
    nodes = refresh(nodes, lost, config.roll_up)
    objects = tree.objects.join(news.select("stream_id", "w_new"), "stream_id", "left").select("stream_id", "leaf_id", "w_indexed", F.coalesce("w_new", "w_current").alias("w_current"))
    return Tree(nodes, tree.members, objects, update_no), lost


def descend(tree: Tree, objects: DataFrame, config: TreeConfig) -> DataFrame:
    """(node_id, stream_id, side, d1, d2) of new objects (stream_id, w) on the way to their leaves: a join for each level.

    A level's nodes are joined by their id; the plan is cut after each level.
    """
    scratch = Scratch(objects.sparkSession, "descend")
    here = scratch.cut(objects.select("stream_id", "w").withColumn("node_id", F.lit(1).cast("long")))
    out = None
    for _ in range(tree.height() + 1):
        rows = look_up(here, tree.nodes.select("node_id", "p1", "p2", "cut", "is_leaf"), tree.height(), tree.width())
        second = F.coalesce(distance("w", "p2", config.metric, config.gap), F.lit(0))  # balls have one pivot
        far = rows.select("node_id", "stream_id", "w", "cut", "is_leaf", distance("w", "p1", config.metric, config.gap).alias("d1"), second.alias("d2"))
        sided = scratch.cut(far.withColumn("side", F.when(F.coalesce(F.col("d1") - F.col("d2") <= F.col("cut"), F.lit(True)), 1).otherwise(2)))
        step = sided.select("node_id", "stream_id", "side", F.coalesce("d1", F.lit(0)).alias("d1"), F.coalesce("d2", F.lit(0)).alias("d2"))
        out = step if out is None else out.unionByName(step)
        here = sided.where("not is_leaf").select("stream_id", "w", (F.col("node_id") * 2 + F.col("side") - 1).alias("node_id"))
    return out


def insert(tree: Tree, objects: DataFrame, config: TreeConfig = TreeConfig(), split: bool = True) -> Tree:
    """New objects (stream_id, w) at the leaves they belong to. A node that m of them pass counts them all as correct: E' = (E n + m) / (n + m)."""
    scratch, update_no = Scratch(objects.sparkSession, "insert"), tree.update_no + 1
    new = scratch.cut(objects.select("stream_id", "w"))
    way = scratch.cut(descend(tree, new, config))
    counts = way.groupBy("node_id").agg(F.count("*").alias("m"), F.count_if(F.col("side") == 1).alias("m1"))
    row = tree.nodes.join(counts, "node_id", "left").withColumns({c: F.coalesce(c, F.lit(0)) for c in ("m", "m1")})
    nodes = row.withColumns(
        {
            "correctness": F.when(F.col("m") > 0, (F.col("correctness") * F.col("n") + F.col("m")) / (F.col("n") + F.col("m"))).otherwise(F.col("correctness")),
            "changed_at": F.when(F.col("m") > 0, update_no).otherwise(F.col("changed_at")),
            "n1": F.col("n1") + F.col("m1"),
            "n2": F.col("n2") + F.col("m") - F.col("m1"),
        }
    ).withColumn("n", F.col("n") + F.col("m")).select(tree.nodes.columns)
    nodes = refresh(nodes, counts.select("node_id"), config.roll_up)
    leaf = way.groupBy("stream_id").agg(F.max("node_id").alias("leaf_id"))
    placed = new.join(leaf, "stream_id").select("stream_id", "leaf_id", F.col("w").alias("w_indexed"), F.col("w").alias("w_current"))
    out = Tree(nodes, tree.members.unionByName(way), tree.objects.unionByName(placed), update_no).cut(scratch)
    return split_leaves(out, config) if split else out


def split_leaves(tree: Tree, config: TreeConfig) -> Tree:
    """Leaves of ``min_split`` members or more become inner nodes; each side of them is built anew."""
    scratch = Scratch(tree.nodes.sparkSession, "split")
    full = tree.nodes.where(F.col("is_leaf") & (F.col("n") >= config.min_split) & ((F.col("p1").isNull()) | ((F.col("n1") >= 2) & (F.col("n2") >= 2))))
    full = scratch.cut(full.select("node_id", "level", (F.col("p1").isNull()).alias("bare")))
    if not full.limit(1).count():
        return tree
    base = tree.members.join(full, "node_id").join(tree.objects.select("stream_id", F.col("w_current").alias("w")), "stream_id")
    parts = base.select((F.when(F.col("bare"), F.col("node_id")).otherwise(F.col("node_id") * 2 + F.col("side") - 1)).alias("node_id"), F.when(F.col("bare"), F.col("level")).otherwise(F.col("level") + 1).alias("level"), "stream_id", "w")
    grown = scratch.cut(_subtrees(parts, config, tree.update_no))
    nodes, members = _parts(grown)
    bare = full.where("bare").select("node_id")
    kept = tree.nodes.join(bare, "node_id", "left_anti").join(full.where("not bare").select("node_id", F.lit(True).alias("now_inner")), "node_id", "left")
    kept = kept.withColumn("is_leaf", F.col("is_leaf") & F.col("now_inner").isNull()).drop("now_inner").select(tree.nodes.columns)
    out_nodes = refresh(kept.unionByName(nodes), full.select("node_id"), config.roll_up)
    out_members = tree.members.join(bare, "node_id", "left_anti").unionByName(members)
    return Tree(out_nodes, out_members, _placed(tree.objects, members), tree.update_no).cut(scratch)


def _subtrees(rows: DataFrame, config: TreeConfig, update_no: int) -> DataFrame:
    return rows.groupBy("node_id").applyInPandas(_finish(config, update_no), SUBTREE)


def _parts(built: DataFrame) -> tuple[DataFrame, DataFrame]:
    return built.where("kind = 'node'").select(*[c.split()[0] for c in NODES.split(", ")]), built.where("kind = 'member'").select("node_id", "stream_id", "side", "d1", "d2")


def _placed(objects: DataFrame, members: DataFrame) -> DataFrame:
    """Objects with the leaves that new member rows give them; those get their current window as the indexed one."""
    leaf = members.groupBy("stream_id").agg(F.max("node_id").alias("new_leaf"))
    out = objects.join(leaf, "stream_id", "left")
    return out.select("stream_id", F.coalesce("new_leaf", "leaf_id").alias("leaf_id"), F.when(F.col("new_leaf").isNull(), F.col("w_indexed")).otherwise(F.col("w_current")).alias("w_indexed"), "w_current")


def delete(tree: Tree, ids: DataFrame, config: TreeConfig = TreeConfig()) -> Tree:
    """Objects (stream_id) leave all their nodes; pivots are snapshots, so one that leaves goes on as a pivot."""
    scratch = Scratch(ids.sparkSession, "delete")
    gone = ids.select("stream_id").distinct()
    members = scratch.cut(tree.members.join(gone, "stream_id", "left_anti").select(tree.members.columns))
    counts = members.groupBy("node_id").agg(F.count("*").alias("m"), F.count_if(F.col("side") == 1).alias("m1"))
    row = tree.nodes.join(counts, "node_id", "left").withColumns({c: F.coalesce(c, F.lit(0)) for c in ("m", "m1")})
    nodes = row.withColumns({"changed_at": F.when(F.col("m") < F.col("n"), tree.update_no + 1).otherwise(F.col("changed_at")), "n": F.col("m"), "n1": F.col("m1"), "n2": F.col("m") - F.col("m1")}).select(tree.nodes.columns)
    return Tree(roll_up(nodes, config.roll_up), members, tree.objects.join(gone, "stream_id", "left_anti"), tree.update_no + 1).cut(scratch)


def rebuild(tree: Tree, node_id: int, config: TreeConfig = TreeConfig(), first: str = "shift") -> Tree:
    """The sub-tree of a node built anew over its members' current windows.

    ``first="shift"`` moves one pivot of the node at most, to an object near it; ``choose`` picks both anew. Nodes above keep
    their correctness and distances, and get their confidence from the new sides. A sub-tree of at most ``local_cap`` objects is built by one
    task; larger ones go the way of ``construct``.
    """
    scratch = Scratch(tree.nodes.sparkSession, "rebuild")
    inside = scratch.cut(tree.members.where(F.col("node_id") == node_id).select("stream_id").join(tree.objects.select("stream_id", F.col("w_current").alias("w")), "stream_id"))
    old = tree.nodes.where(F.col("node_id") == node_id).first()
    if old is None:
        raise KeyError(f"no node {node_id}")
    moves = first == "shift" and old["p1"] is not None and old["p2"] is not None and node_id != 1
    if moves and old["n"] <= config.local_cap:
        held = old.asDict()

        def run(pdf: pd.DataFrame) -> pd.DataFrame:
            pdf = pdf.sort_values("stream_id")
            local = LocalTree(pdf["stream_id"].to_numpy(), np.array(pdf["w"].tolist()), config, root_id=node_id, level=held["level"], build=False)
            keep = Node(node_id, held["level"], held["p1_id"], held["p2_id"], np.array(held["p1"]), np.array(held["p2"]), near1=list(held["near1"]), near2=list(held["near2"]))
            local.update_no = tree_no
            local.construct(node_id, np.arange(len(local.ids)), held["level"], keep)
            return subtree_rows(local)

        tree_no = tree.update_no
        nodes, members = _parts(scratch.cut(inside.withColumn("node_id", F.lit(node_id)).groupBy("node_id").applyInPandas(run, SUBTREE)))
    else:
        chosen = shifted(inside.withColumn("node_id", F.lit(node_id).cast("long")), node_id, old.asDict(), config, old["n"]) if moves else None
        part = construct(inside, config, node_id, old["level"], tree.update_no, chosen)
        nodes, members = part.nodes, part.members
    outside = ~under("node_id", node_id)
    merged = tree.nodes.where(outside).unionByName(nodes)
    out = Tree(roll_up(merged, config.roll_up), tree.members.where(outside).unionByName(members), _placed(tree.objects, members), tree.update_no)
    return out.cut(scratch)


def rebuild_all(tree: Tree, config: TreeConfig = TreeConfig()) -> Tree:
    return construct(tree.objects.select("stream_id", F.col("w_current").alias("w")), config, update_no=tree.update_no)


def reinsert(tree: Tree, changes: DataFrame, config: TreeConfig = TreeConfig()) -> Tree:
    """The eager way: changed objects are deleted and inserted again by their new windows."""
    after = delete(tree, changes.select("stream_id"), config)
    out = insert(after, changes.select("stream_id", F.col("w_new").alias("w")), config)
    nodes = out.nodes.withColumns({"correctness": F.lit(1.0), "confidence": F.lit(1.0)})
    return Tree(nodes.select(out.nodes.columns), out.members, out.objects, tree.update_no + 1)
