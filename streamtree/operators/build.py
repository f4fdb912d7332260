"""Construction of a tree over any number of objects, level by level, with small sub-trees finished in memory.

All open nodes of a level are split in the same few jobs. A node of at most ``local_cap`` objects is handed whole to
one task, which builds its sub-tree with the in-memory kernel; the levels above need a round each. Ranks of the portable random order
decide on pivots, so the same tree comes out whatever the partitions are, and whether nodes are split by rounds or in memory.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..config import TreeConfig
from ..functions.distance import distance, metric
from ..functions.migration import mixed
from ..plans.store import Scratch
from . import tiles
from .kernels import LocalTree, Node, lower_median
from .model import MEMBERS, NODES, TOP, WIDTH, Tree, look_up

SUBTREE = "kind string, " + NODES.replace("node_id long, level int", "node_id long, level int, stream_id long, side int, d1 long, d2 long")


def tables_of(tree: LocalTree) -> tuple[pd.DataFrame, pd.DataFrame]:
    """Node and member rows of a tree in memory."""
    nodes, members = [], []
    for n, x in tree.nodes.items():
        n1 = int(x.first.sum()) if x.p1 is not None else x.n
        nodes.append((n, x.level, x.p1_id if x.p1 is not None else None, x.p2_id if x.p2 is not None else None, None if x.p1 is None else x.p1.tolist(), None if x.p2 is None else x.p2.tolist(), int(x.cut), n1, x.n - n1, x.n, x.correctness, x.confidence, x.leaf, x.near1, x.near2, x.changed_at))
        side = np.where(x.first, 1, 2) if x.p1 is not None else np.ones(x.n, int)
        members.append(pd.DataFrame({"node_id": n, "stream_id": tree.ids[x.rows], "side": side, "d1": x.d1, "d2": x.d2}))
    names = [c.split()[0] for c in NODES.split(", ")]
    return pd.DataFrame(nodes, columns=names), pd.concat(members) if members else pd.DataFrame(columns=[c.split()[0] for c in MEMBERS.split(", ")])


def candidate_pairs(frontier: DataFrame, config: TreeConfig) -> DataFrame:
    """(node_id, pair, a_id, a, b_id, b): neighbours in each node's random order, the first ``pairs`` of them or all.

    With a bound only the members of smallest rank are kept, by a limit within groups that works before the shuffle.
    """
    most = 2 if config.pivots != "spread" else None if config.pairs is None else 2 * config.pairs
    by = Window.partitionBy("node_id").orderBy(F.expr(mixed(config.seed, "node_id", "stream_id")), "stream_id")
    ranked = frontier.select("node_id", "stream_id", "w", (F.row_number().over(by) - 1).alias("r"))
    ranked = ranked if most is None else ranked.where(F.col("r") < most)
    pick = lambda c, i: F.max(F.when(F.col("r") % 2 == i, F.col(c)))
    pairs = ranked.groupBy("node_id", F.floor(F.col("r") / 2).cast("int").alias("pair"))
    return pairs.agg(pick("stream_id", 0).alias("a_id"), pick("w", 0).alias("a"), pick("stream_id", 1).alias("b_id"), pick("w", 1).alias("b")).where("b is not null")


#: Members of a node up to which one group counts its values for the median; beyond, passes over ranges of values find the same one.
EXACT = 1_000_000
#: Bytes of candidate pivots that go to all tasks.
TABLED = 32 << 20
#: Ranges that a pass counts.
BINS = 4096


def medians(rows: DataFrame, keys: list[str], few: bool = True, bins: int = BINS) -> DataFrame:
    """(keys, cut): the exact lower median of ``psi`` (whole numbers) in each group of any size.

    A pass counts the values of each group in ``bins`` equal ranges and goes on inside the range that holds the middle one; counts are
    added up in each task first, so no group meets in one place. ``few``: the groups are few enough to be broadcast.
    """
    scratch = Scratch(rows.sparkSession, "median")
    state = rows.groupBy(*keys).agg(F.min("psi").alias("lo"), F.max("psi").alias("hi"), F.count("*").alias("n"))
    state = scratch.cut(state.select(*keys, "lo", "hi", F.expr("(n - 1) div 2").alias("k")))
    width = F.expr(f"(hi - lo) div {bins} + 1")
    while state.agg(F.max(F.col("hi") - F.col("lo"))).first()[0]:
        inside = rows.join(F.broadcast(state) if few else state, keys).where("psi between lo and hi")
        counts = inside.groupBy(*keys, "lo", "hi", "k", F.expr(f"(psi - lo) div ((hi - lo) div {bins} + 1)").alias("bin")).agg(F.count("*").alias("n"))
        upto = F.sum("n").over(Window.partitionBy(*keys).orderBy("bin"))
        here = counts.withColumn("upto", upto).where("upto > k and upto - n <= k")
        low = F.col("lo") + F.col("bin") * width
        state = scratch.cut(here.select(*keys, low.alias("lo"), F.least("hi", low + width - 1).alias("hi"), (F.col("k") - F.col("upto") + F.col("n")).alias("k")))
    return state.select(*keys, F.col("lo").alias("cut"))


def _cuts(rows: DataFrame, keys: list[str], config: TreeConfig, largest: int, few: bool) -> tuple[DataFrame, DataFrame]:
    """``rows`` (keys, psi, ...), written if several passes need them, and (keys, cut)."""
    if config.cut == "median" and largest > EXACT:
        rows = rows if hasattr(rows, "_scratch_path") else Scratch(rows.sparkSession, "cuts").cut(rows)
        return rows, medians(rows, keys, few)
    if config.cut == "zero":
        return rows, rows.select(*keys).distinct().withColumn("cut", F.lit(0).cast("long"))
    how = F.percentile_approx("psi", 0.5, 100_000) if config.cut == "approx" else F.expr("percentile_disc(0.5) within group (order by psi)")
    return rows, rows.groupBy(*keys).agg(how.cast("long").alias("cut"))


def _scored(members: DataFrame, config: TreeConfig) -> DataFrame:
    """The members that pivots are scored on: all, or the first ``sample`` of each node's random order."""
    if config.sample is None:
        return members
    by = Window.partitionBy("node_id").orderBy(F.expr(mixed(config.seed, "node_id", "stream_id")), "stream_id")
    return members.withColumn("r", F.row_number().over(by)).where(F.col("r") <= config.sample).drop("r")


def _spread(rows: DataFrame, keys: list[str], config: TreeConfig, largest: int, few: bool) -> DataFrame:
    """(keys, cut, spread) of ``psi``: its lower median and how far it spreads about that."""
    rows, cuts = _cuts(rows, keys, config, 0 if config.sample is not None else largest, few)
    gap = F.abs(F.col("cut") - F.col("psi"))
    spread = {"stddev": F.stddev_pop(gap), "mean": F.avg(gap), "min": F.min(gap).cast("double")}[config.objective]
    return rows.join(cuts, keys).groupBy(*keys, "cut").agg(spread.alias("spread"))


def _tabled(members: DataFrame, pairs: pa.Table, config: TreeConfig) -> DataFrame:
    """(node_id, pair, cut, spread) by tables of distances: a node's pivots meet its members a block at a time, and the differences of a pair come together in one task."""
    nodes, which = np.asarray(pairs["node_id"]), np.asarray(pairs["pair"])
    sides = np.array([pairs["a"].to_pylist(), pairs["b"].to_pylist()], np.int64)
    name, gap, objective = config.metric, config.gap, {"stddev": np.std, "mean": np.mean, "min": np.min}[config.objective]

    def psi(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            own, w = np.asarray(batch.column(0)), np.asarray(batch.column(1).flatten()).reshape(batch.num_rows, -1)
            for n in np.unique(own):
                at = np.flatnonzero(nodes == n)
                d = tiles.table(name, sides[:, at].reshape(-1, w.shape[1]), w[own == n], gap)
                found = d[: len(at)] - d[len(at) :]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(found.size, n)), pa.array(np.repeat(which[at], found.shape[1])), pa.array(found.ravel())], ["node_id", "pair", "psi"])

    def spread(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        psi = pdf["psi"].to_numpy()
        cut = int(lower_median(psi))
        return pd.DataFrame({"node_id": [key[0]], "pair": [key[1]], "cut": [cut], "spread": [float(objective(np.abs(cut - psi)))]})

    rows = members.select("node_id", "w").mapInArrow(psi, "node_id long, pair int, psi long")
    return rows.groupBy("node_id", "pair").applyInPandas(spread, "node_id long, pair int, cut long, spread double")


def spreads(members: DataFrame, pairs: DataFrame, config: TreeConfig, height: int = 0, largest: int = 0, width: int = WIDTH) -> DataFrame:
    """(node_id, pair, cut, spread): for each candidate pair the lower median of the members' differences and how far these spread about it."""
    members = _scored(members, config)
    few = config.pairs is not None and height < TOP
    if few and config.cut == "median" and largest <= EXACT and pairs.count() * 2 * width <= TABLED:
        held = pairs.select("node_id", "pair", "a", "b").toArrow()
        if held.num_rows:
            return _tabled(members, held, config)
    both = members.join(pairs, "node_id") if config.pairs is None else look_up(members, pairs, height, 2 * config.pairs * width)
    rows = both.select("node_id", "pair", (distance("w", "a", config.metric, config.gap) - distance("w", "b", config.metric, config.gap)).alias("psi"))
    return _spread(rows, ["node_id", "pair"], config, largest, few)


def shift_scores(members: DataFrame, held: dict, config: TreeConfig, largest: int = 0) -> DataFrame:
    """(which, place, cand_id, cand, spread): for each object near pivot ``which`` of one node, how far the members' differences spread with it in that pivot's place.

    ``held`` has the node's p1, p2, near1 and near2: at most twice ``near`` candidates, whatever the node's size.
    """
    spark = members.sparkSession
    near = [(i, place, int(x)) for i in (1, 2) for place, x in enumerate(held[f"near{i}"])]
    cand = spark.createDataFrame(near, "which int, place int, cand_id long").join(members.select(F.col("stream_id").alias("cand_id"), F.col("w").alias("cand")), "cand_id")
    cand = Scratch(spark, "shift").cut(cand)
    kept = {i: F.lit([int(x) for x in held[f"p{i}"]]).cast("array<long>") for i in (1, 2)}
    far = _scored(members, config).select("w", distance("w", kept[1], config.metric, config.gap).alias("d1"), distance("w", kept[2], config.metric, config.gap).alias("d2"))
    rows = far.join(F.broadcast(cand.select("which", "cand_id", "cand")), F.lit(True)).select("which", "cand_id", "d1", "d2", distance("w", "cand", config.metric, config.gap).alias("d"))
    psi = rows.select("which", "cand_id", F.when(F.col("which") == 1, F.col("d") - F.col("d2")).otherwise(F.col("d1") - F.col("d")).alias("psi"))
    return cand.join(_spread(psi, ["which", "cand_id"], config, largest, True).drop("cut"), ["which", "cand_id"])


def shifted(members: DataFrame, node_id: int, held: dict, config: TreeConfig, largest: int = 0) -> DataFrame:
    """(node_id, a_id, a, b_id, b): the pivots of a node of any size after one of them at most moved to an object near it. The scores of twice ``near`` objects come to the driver."""
    best = {1: None, 2: None}
    for r in shift_scores(members, held, config, largest).orderBy("which", "place").collect():
        if r["spread"] > 0 and (best[r["which"]] is None or round(r["spread"], 6) > round(best[r["which"]]["spread"], 6)):
            best[r["which"]] = r
    pivots = [(held["p1_id"], list(held["p1"])), (held["p2_id"], list(held["p2"]))]
    one, two = best[1], best[2]
    if one is not None and (two is None or one["spread"] > two["spread"]):
        pivots[0] = (one["cand_id"], list(one["cand"]))
    elif two is not None:
        pivots[1] = (two["cand_id"], list(two["cand"]))
    return members.sparkSession.createDataFrame([(node_id, *pivots[0], *pivots[1])], "node_id long, a_id long, a array<long>, b_id long, b array<long>")


def split_level(frontier: DataFrame, config: TreeConfig, level: int, largest: int = 0, width: int = WIDTH, chosen: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """(members, chosen pivots and cut) of all open nodes of a level.

    ``frontier`` has (node_id, stream_id, w); ``largest``: members of its largest node; ``width``: bytes of its longest window; ``chosen``: pivots that are given.
    """
    if chosen is not None:
        pass
    elif config.rule == "ball":  # one pivot: the first of the node's random order
        rank = F.struct(F.expr(mixed(config.seed, "node_id", "stream_id")).alias("x"), F.col("stream_id").alias("i"))
        first = frontier.groupBy("node_id").agg(F.min_by(F.struct("stream_id", "w"), rank).alias("p"))
        chosen = first.select("node_id", F.col("p.stream_id").alias("a_id"), F.col("p.w").alias("a"), F.lit(None).cast("long").alias("b_id"), F.lit(None).cast("array<long>").alias("b"))
    else:
        pairs = Scratch(frontier.sparkSession, "pairs").cut(candidate_pairs(frontier, config))
        if config.pivots == "spread":
            scored = spreads(frontier, pairs, config, level, largest, width)
            best = scored.groupBy("node_id").agg(F.max_by("pair", F.struct(F.round("spread", 6), -F.col("pair"))).alias("pair"))
            pairs = pairs.join(best, ["node_id", "pair"])
        chosen = pairs.select("node_id", "a_id", "a", "b_id", "b")
    scratch = Scratch(frontier.sparkSession, "split")
    chosen = scratch.cut(chosen)  # pivots are chosen once and not for each table that follows from them
    second = F.lit(0).cast("long") if config.rule == "ball" else distance("w", "b", config.metric, config.gap)
    routed = look_up(frontier, chosen, level, 2 * width).select("node_id", "stream_id", distance("w", "a", config.metric, config.gap).alias("d1"), second.alias("d2"))
    routed, cuts = _cuts(scratch.cut(routed.withColumn("psi", F.col("d1") - F.col("d2"))), ["node_id"], config, largest, level < TOP)
    members = look_up(routed, cuts, level).select("node_id", "stream_id", F.when(F.col("psi") <= F.col("cut"), 1).otherwise(2).alias("side"), "d1", "d2")
    return members, chosen.join(cuts, "node_id")


def near_lists(members: DataFrame, p: int) -> DataFrame:
    """(node_id, near1, near2): the p members closest to each pivot, from the cached distances."""
    out = None
    for side, d in (("near1", "d1"), ("near2", "d2")):
        by = Window.partitionBy("node_id").orderBy(d, "stream_id")
        top = members.select("node_id", "stream_id", F.row_number().over(by).alias("r")).where(F.col("r") <= p)
        one = top.groupBy("node_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("r", "stream_id"))), lambda x: x["stream_id"]).alias(side))
        out = one if out is None else out.join(one, "node_id")
    return out


def subtree_rows(tree: LocalTree) -> pd.DataFrame:
    """Node and member rows of a tree in memory in the one schema that a task can return."""
    nodes, members = tables_of(tree)
    nodes.insert(0, "kind", "node")
    members.insert(0, "kind", "member")
    names = [c.split()[0] for c in SUBTREE.split(", ")]
    out = pd.concat([nodes, members], ignore_index=True)[names]
    for c in ("p1_id", "p2_id", "stream_id", "side", "d1", "d2", "level", "cut", "n1", "n2", "n", "changed_at"):
        out[c] = out[c].astype("Int64")
    out["is_leaf"] = out["is_leaf"].astype("boolean")
    for c in ("p1", "p2", "near1", "near2"):
        out[c] = [x if isinstance(x, list) else None for x in out[c]]
    return out


def _finish(config: TreeConfig, update_no: int):
    """Builds the sub-tree of a whole group."""

    def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("stream_id")
        tree = LocalTree(pdf["stream_id"].to_numpy(), np.array(pdf["w"].tolist()), config, root_id=int(key[0]), level=int(pdf["level"].iloc[0]))
        for x in tree.nodes.values():
            x.changed_at = update_no
        return subtree_rows(tree)

    return run


def checked(base: DataFrame) -> int:
    """Bytes of a window, after a check that all are there, equally long and without nulls, and that no id is null or there twice."""
    bad = F.col("stream_id").isNull() | F.col("w").isNull() | F.exists("w", lambda x: x.isNull())
    n_bad, least, most = base.agg(F.count_if(bad), F.min(F.size("w")), F.max(F.size("w"))).first()
    if n_bad:
        raise ValueError(f"{n_bad} objects have no id, no window, or nulls in it")
    if least != most:
        raise ValueError(f"windows are {least} to {most} values long: a tree needs equal lengths")
    twice = base.groupBy("stream_id").agg(F.count("*").alias("n")).where("n > 1").limit(1).collect()
    if twice:
        raise ValueError(f"stream {twice[0]['stream_id']} is there {twice[0]['n']} times")
    return 8 * (most or 0)


def construct(objects: DataFrame, config: TreeConfig = TreeConfig(), root_id: int = 1, level: int = 0, update_no: int = 0, chosen: DataFrame | None = None) -> Tree:
    """A tree over ``objects`` (stream_id, w). Null or repeated ids, null windows, windows with nulls or of unequal lengths are refused, as are metrics that don't give whole numbers, which the tables hold. ``chosen``: the root's pivots, if they are given (for a root above ``local_cap``)."""
    if not metric(config.metric).integral:
        raise ValueError(f"a tree over tables keeps whole distances, which {config.metric!r} doesn't give")
    scratch = Scratch(objects.sparkSession, "build")
    base = scratch.cut(objects.select(F.col("stream_id").cast("long").alias("stream_id"), F.col("w").cast("array<long>").alias("w")))
    width = checked(base)
    # open nodes and small ones are kept as ids, and windows are joined to them where they are needed, so that one copy is on disk
    frontier = base.select("stream_id", F.lit(root_id).cast("long").alias("node_id"))
    nodes = members = small = None
    first_level, parts, used = level, 2 * objects.sparkSession.sparkContext.defaultParallelism, [base]
    while True:
        sizes = scratch.cut(frontier.groupBy("node_id").agg(F.count("*").alias("n")))
        large = sizes.where(F.col("n") > config.local_cap)
        rest = frontier.join(F.broadcast(large.select("node_id")), "node_id", "left_anti") if large.limit(1).count() else frontier
        rest = rest.withColumn("level", F.lit(level))
        small = rest if small is None else small.unionByName(rest)
        if not large.limit(1).count():
            break
        # open nodes above the cap are fewer than objects / cap: a table of ids that grows with the input divided by the cap
        open_nodes = frontier.join(F.broadcast(large.select("node_id")), "node_id", "left_semi")
        open_nodes = base.withColumn("node_id", F.lit(root_id).cast("long")) if not level - first_level else open_nodes.join(base, "stream_id")
        open_nodes = scratch.cut(open_nodes.select("node_id", "stream_id", "w").repartition(parts, "stream_id"))  # a row costs many distances, so few bytes are much work
        routed, picked = split_level(open_nodes, config, level, large.agg(F.max("n")).first()[0], width, chosen)
        chosen, picked = None, scratch.cut(picked)
        routed = scratch.cut(routed)
        counts = routed.groupBy("node_id").agg(F.count_if(F.col("side") == 1).alias("n1"), F.count_if(F.col("side") == 2).alias("n2"), F.count("*").alias("n"))
        row = picked.join(counts, "node_id").join(near_lists(routed, config.near), "node_id")
        split = (F.col("n1") >= 2) & (F.col("n2") >= 2) & (F.col("n") >= config.min_split)
        row = scratch.cut(row.select("node_id", F.lit(level).alias("level"), F.col("a_id").alias("p1_id"), F.col("b_id").alias("p2_id"), F.col("a").alias("p1"), F.col("b").alias("p2"), "cut", "n1", "n2", "n", F.lit(1.0).alias("correctness"), F.lit(1.0).alias("confidence"), (~split).alias("is_leaf"), "near1", "near2", F.lit(update_no).alias("changed_at")))
        nodes = row if nodes is None else nodes.unionByName(row)
        members = routed if members is None else members.unionByName(routed)
        inner = row.where("not is_leaf").select("node_id")
        down = routed.join(F.broadcast(inner), "node_id", "left_semi").select("stream_id", (F.col("node_id") * 2 + F.col("side") - 1).alias("node_id"))
        frontier = scratch.cut(down)
        scratch.drop(open_nodes)
        used += [row, routed, frontier]
        level += 1
    small = base.withColumns({"node_id": F.lit(root_id).cast("long"), "level": F.lit(level)}) if nodes is None else base.join(small, "stream_id")
    built = scratch.cut(small.groupBy("node_id").applyInPandas(_finish(config, update_no), SUBTREE))
    low_nodes = built.where("kind = 'node'").select(*[c.split()[0] for c in NODES.split(", ")])
    low_members = built.where("kind = 'member'").select("node_id", "stream_id", "side", "d1", "d2")
    nodes = low_nodes if nodes is None else nodes.unionByName(low_nodes)
    members = low_members if members is None else members.unionByName(low_members)
    leaf = members.groupBy("stream_id").agg(F.max("node_id").alias("leaf_id"))
    placed = base.join(leaf, "stream_id").select("stream_id", "leaf_id", F.col("w").alias("w_indexed"), F.col("w").alias("w_current"))
    tree = Tree(nodes, members, placed, update_no).cut(scratch)
    for table in [built, *used]:
        scratch.drop(table)
    return tree


def as_local(tree: Tree, config: TreeConfig) -> LocalTree:
    """A small tree in memory, for replays and searches by one task; refused beyond ``local_cap`` objects."""
    if tree.objects.limit(config.local_cap + 1).count() > config.local_cap:
        raise ValueError(f"the tree has over {config.local_cap} objects")
    objects = tree.objects.orderBy("stream_id").toPandas()
    out = LocalTree(objects["stream_id"].to_numpy(), np.array(objects["w_indexed"].tolist()), config, build=False)
    out.current = np.array(objects["w_current"].tolist())
    place = {int(i): r for r, i in enumerate(out.ids)}
    by = {n: g for n, g in tree.members.toPandas().groupby("node_id")}
    for r in tree.nodes.collect():
        g = by.get(r["node_id"])
        node = Node(r["node_id"], r["level"], -1 if r["p1_id"] is None else r["p1_id"], -1 if r["p2_id"] is None else r["p2_id"], None if r["p1"] is None else np.array(r["p1"]), None if r["p2"] is None else np.array(r["p2"]), r["cut"], leaf=r["is_leaf"], correctness=r["correctness"], confidence=r["confidence"], near1=list(r["near1"]), near2=list(r["near2"]), changed_at=r["changed_at"])
        if g is not None:
            g = g.sort_values("stream_id")
            node.rows, node.d1, node.d2 = np.array([place[i] for i in g["stream_id"]]), g["d1"].to_numpy(), g["d2"].to_numpy()
        out.nodes[r["node_id"]] = node
    return out


