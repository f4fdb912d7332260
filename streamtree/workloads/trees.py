"""Queries over trees: pivots, splits, confidence, upkeep and answers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import TreeConfig
from ..functions import migration as M
from ..functions.distance import distance
from ..operators import build, confidence, knn, metrics, model, policy, update
from ..plans.store import Scratch
from ..sources import series as S
from . import sqltext as Q
from .streams import _STARTS, _long, _queries, _start_windows

CONFIG = TreeConfig()


def _later_windows(spark: SparkSession, sf_dir: str, updates: int) -> DataFrame:
    return S.windows(S.integrate(S.supplier_prices(spark, sf_dir)), 20, updates=updates)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Build over the suppliers' first windows, observe five updates under the threshold policy, and answer with a guarantee."""
    scratch = Scratch(spark, "flagship")
    windows = scratch.cut(_later_windows(spark, sf_dir, 5))
    tree = build.construct(windows.where("update_no = 0").select("stream_id", "w"), CONFIG)
    steps = scratch.cut(S.changes(windows))
    for u in range(1, 6):
        tree, _ = policy.maintain(tree, steps.where(F.col("update_no") == u), CONFIG)
    now = windows.where("update_no = 5").select("stream_id", "w")
    queries = _queries(now, CONFIG.neighbours(now.count()), 1)
    return knn.with_guarantee(knn.tree_knn(queries, tree, CONFIG), queries, tree, CONFIG)


def _root(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(objects, members, chosen pivots) of the root over the suppliers' first windows."""
    objects = Scratch(spark, "root").cut(_start_windows(spark, sf_dir))
    members, chosen = build.split_level(objects.withColumn("node_id", F.lit(1).cast("long")), CONFIG, 0)
    return objects, members, chosen


def q_pivot_spread_root(spark: SparkSession, sf_dir: str) -> DataFrame:
    frontier = _start_windows(spark, sf_dir).withColumn("node_id", F.lit(1).cast("long"))
    pairs = build.candidate_pairs(frontier, CONFIG)
    out = build.spreads(frontier, pairs, CONFIG).join(pairs, ["node_id", "pair"])
    return out.select(F.col("pair").cast("long").alias("pair"), "a_id", "b_id", "cut", F.round("spread", 3).alias("spread"))


def q_root_split(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, members, chosen = _root(spark, sf_dir)
    return members.join(chosen, "node_id").groupBy("a_id", "b_id", "cut", F.col("side").cast("long").alias("side")).agg(F.count("*").alias("n"), F.sum("d1").alias("s1"), F.sum("d2").alias("s2"))


def q_near_lists_root(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, members, _ = _root(spark, sf_dir)
    near = build.near_lists(members, CONFIG.near)
    both = [near.select(F.lit(i).cast("long").alias("pivot"), F.posexplode(f"near{i}").alias("place", "stream_id")) for i in (1, 2)]
    return _long(both[0].unionByName(both[1]), "place")


def q_pivot_shift_root(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Spread of each pair of one pivot and an object near the other: what a shift chooses from."""
    objects, members, chosen = _root(spark, sf_dir)
    held = chosen.join(build.near_lists(members, CONFIG.near), "node_id").select(F.col("a").alias("p1"), F.col("b").alias("p2"), "near1", "near2").first().asDict()
    scores = build.shift_scores(objects.withColumn("node_id", F.lit(1).cast("long")), held, CONFIG)
    return scores.select(F.col("which").cast("long").alias("which"), "cand_id", F.round("spread", 3).alias("spread"))


def q_displacement_root(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Displacement and chance of each object at the root for the first update, in three forms."""
    _, members, chosen = _root(spark, sf_dir)
    sizes = update.change_sizes(S.changes(_later_windows(spark, sf_dir, 1)), CONFIG)
    rows = members.join(sizes, "stream_id").join(chosen.select("node_id", "cut"), "node_id")
    forms = {f: M.displacement("delta", "d1", "d2", "cut", f) for f in ("printed", "centred", "plain")}
    return rows.select("stream_id", *[F.round(x, 6).alias(f) for f, x in forms.items()], F.round(M.p_cross(forms["printed"]), 6).alias("p"), M.cannot_cross("delta", "d1", "d2", "cut").alias("certain"))


def q_observe_root_loss(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the first update takes from the root's correctness."""
    objects = _start_windows(spark, sf_dir)
    tree = build.construct(objects, CONFIG)
    after, _ = update.observe_changes(tree, S.changes(_later_windows(spark, sf_dir, 1)), CONFIG)
    return after.nodes.where("node_id = 1").select("n", F.round(F.lit(1.0) - F.col("correctness"), 6).alias("loss"))


def q_audit_correctness_root(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Objects whose window after 20 updates is on the other side of the root."""
    tree = build.construct(_start_windows(spark, sf_dir), CONFIG)
    w = _later_windows(spark, sf_dir, 20).where("update_no in (0, 20)")
    stale, _ = policy.maintain(tree, S.changes(w), CONFIG.with_(policy="frozen"))
    ok = confidence.partitioned_ok(stale).where("node_id = 1")
    return ok.agg(F.count("*").alias("n"), F.count_if("ok").alias("right"))


def q_knn_tree_fresh(spark: SparkSession, sf_dir: str) -> DataFrame:
    objects = _start_windows(spark, sf_dir)
    tree = build.construct(objects, CONFIG)
    return _long(knn.tree_knn(_queries(objects, 10), tree, CONFIG), "rank")


def q_knn_safe_stale(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A tree that ignored 20 updates, searched with room for its drift."""
    scratch = Scratch(spark, "stale")
    w = scratch.cut(_later_windows(spark, sf_dir, 20).where("update_no in (0, 20)"))
    tree = build.construct(w.where("update_no = 0").select("stream_id", "w"), CONFIG)
    stale, _ = policy.maintain(tree, S.changes(w), CONFIG.with_(policy="frozen"))
    return _long(knn.tree_knn(_queries(w.where("update_no = 20").select("stream_id", "w"), 10), stale, CONFIG, "safe"), "rank")


def q_knn_eager(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The eager tree after a change of everything: its answers are exact."""
    scratch = Scratch(spark, "eager")
    w = scratch.cut(_later_windows(spark, sf_dir, 20).where("update_no in (0, 20)"))
    tree = build.construct(w.where("update_no = 0").select("stream_id", "w"), CONFIG)
    fresh, _ = policy.maintain(tree, S.changes(w), CONFIG.with_(policy="eager"))
    return _long(knn.tree_knn(_queries(w.where("update_no = 20").select("stream_id", "w"), 10), fresh, CONFIG), "rank")


def q_accuracy_root_only(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Accuracy of a search that looks at the query's side of the root alone."""
    objects, members, _ = _root(spark, sf_dir)
    sides = members.select("stream_id", "side")
    queries = _queries(objects, 10)
    q = queries.join(sides.withColumnRenamed("stream_id", "query_id"), "query_id")
    pairs = objects.join(sides, "stream_id").join(F.broadcast(q), "side").where("query_id <> stream_id")
    near = knn._ranked(pairs.select("query_id", "k", "stream_id", distance("q", "w").alias("d")))
    return metrics.accuracy(near, knn.exact(queries, objects)).select("query_id", F.round("accuracy", 6).alias("accuracy"))


def q_confidence_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Roll-up over a full tree of five levels whose leaves hold the orders of sixteen groups of customers; urgent orders lower correctness."""
    return _rolled(spark, sf_dir, "paths")


def q_confidence_rollup_levels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rolled(spark, sf_dir, "levels")


def _rolled(spark: SparkSession, sf_dir: str, method: str) -> DataFrame:
    orders = S.table(spark, sf_dir, "orders").select((16 + F.col("o_custkey") % 16).alias("leaf"), (F.col("o_orderpriority") == "1-URGENT").cast("long").alias("urgent"))
    leaves = orders.groupBy("leaf").agg(F.count("*").alias("m"), F.sum("urgent").alias("u"))
    sums = leaves.select("m", "u", F.explode(model.ancestors("leaf")).alias("node_id")).groupBy("node_id").agg(F.sum("m").alias("n"), F.sum("u").alias("u"))
    nodes = sums.select("node_id", model.depth("node_id").cast("int").alias("level"), "n", (1 - F.col("u") / (4 * F.col("n"))).alias("correctness"), F.lit(1.0).alias("confidence"), (F.col("node_id") >= 16).alias("is_leaf"))
    return confidence.roll_up(nodes, method).select("node_id", "n", F.round("confidence", 6).alias("confidence"))


def q_two_levels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Members and cuts of the three topmost nodes over part prices, on random pivots and scalar distances."""
    config = TreeConfig(metric="abs", pivots="random", ws=1)
    objects = S.table(spark, sf_dir, "part").select(F.col("p_partkey").alias("stream_id"), F.array(S.hundredths("p_retailprice")).alias("w"))
    frontier = Scratch(spark, "levels").cut(objects.withColumn("node_id", F.lit(1).cast("long")))
    members, chosen = build.split_level(frontier, config, 0)
    down = members.select("stream_id", (F.col("node_id") * 2 + F.col("side") - 1).alias("node_id")).join(frontier.select("stream_id", "w"), "stream_id")
    members2, chosen2 = build.split_level(down, config, 1)
    rows = members.unionByName(members2).join(chosen.unionByName(chosen2), "node_id")
    return rows.groupBy("node_id", "a_id", "b_id", "cut").agg(F.count_if(F.col("side") == 1).alias("n1"), F.count_if(F.col("side") == 2).alias("n2"))


def q_insert_update(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Root counts after a fifth of the suppliers come late, their correctness lowered first."""
    objects = Scratch(spark, "late").cut(_start_windows(spark, sf_dir))
    tree = build.construct(objects.where("stream_id % 5 <> 0"), CONFIG)
    worn = model.Tree(tree.nodes.withColumn("correctness", F.lit(0.75)), tree.members, tree.objects, 0)
    after = update.insert(worn, objects.where("stream_id % 5 = 0"), CONFIG)
    return after.nodes.where("node_id = 1").select("n", F.round("correctness", 6).alias("correctness"))


def q_delete_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    objects = Scratch(spark, "gone").cut(_start_windows(spark, sf_dir))
    tree = build.construct(objects, CONFIG)
    after = update.delete(tree, objects.where("stream_id % 3 = 0").select("stream_id"), CONFIG)
    return after.nodes.where("node_id = 1").select("n", (F.col("n1") + F.col("n2")).alias("both")).join(after.objects.agg(F.count("*").alias("objects")))


def q_cost_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distances of a build at the root: two for each member, and two for each candidate pair and member."""
    frontier = _start_windows(spark, sf_dir).withColumn("node_id", F.lit(1).cast("long"))
    pairs = build.candidate_pairs(frontier, CONFIG)
    return frontier.join(pairs, "node_id").agg((F.count("*") * 2).alias("select_distances"), (F.countDistinct("stream_id") * 2).alias("route_distances"))


def q_tree_shape(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shape of the tree over user events' first windows."""
    w = S.windows(S.user_events(spark, sf_dir), 20, updates=0).select("stream_id", "w")
    return model.shape(build.construct(w, CONFIG).nodes)


def q_benefits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What rebuilding each node promises after the first update."""
    tree = build.construct(_start_windows(spark, sf_dir), CONFIG)
    after, lost = update.observe_changes(tree, S.changes(_later_windows(spark, sf_dir, 1)), CONFIG)
    return policy.benefits(after.nodes, CONFIG.with_(exclude_root=False), lost).select("node_id", "level", F.round("gain", 6).alias("gain"))


def q_knn_self_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    tree = build.construct(_start_windows(spark, sf_dir), CONFIG)
    return _long(knn.self_join(tree, 5, CONFIG), "rank")


def q_vector_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nearest vectors over a tree with the straight-line metric's sum form, and how often labels agree."""
    config = TreeConfig(metric="l1", ws=64)
    v = S.vectors(spark, sf_dir)
    tree = build.construct(v.select("stream_id", "w"), config)
    queries = v.where("stream_id % 20 = 0").select(F.col("stream_id").alias("query_id"), F.col("w").alias("q"), F.lit(5).alias("k"))
    near = knn.tree_knn(queries, tree, config)
    labels = v.select("stream_id", "label")
    both = near.join(labels, "stream_id").join(labels.select(F.col("stream_id").alias("query_id"), F.col("label").alias("own")), "query_id")
    return both.groupBy("query_id").agg(F.count_if(F.col("label") == F.col("own")).alias("same"), F.max("d").alias("farthest"))


def q_text_copies(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents' word lengths as series: each document at distance zero from an earlier one, exact copies among them, with the first such document."""
    return knn.copies(S.word_lengths(S.table(spark, sf_dir, "documents"), "doc_id", most=None))


def _knn_sql(update: int | None) -> str:
    objects = _STARTS if update is None else f"select stream_id, w from ({Q.windows(Q.walk(Q.LINES), 20, update)}) where update_no = {update}"
    return f"with recursive objects as ({objects}), {Q.erp('select q.stream_id * 100000 + o.stream_id as pid, q.w as a, o.w as b from objects q join objects o on q.stream_id <> o.stream_id where q.stream_id % 20 = 0')} select query_id, rank, stream_id, d from (select pid // 100000 as query_id, pid % 100000 as stream_id, d, row_number() over (partition by pid // 100000 order by d, pid % 100000) as rank from dist) where rank <= 10"


_ROOT = f"with recursive {Q.root()}"
_DELTA = f"""win as ({Q.windows(Q.walk(Q.LINES), 20, 1)}), w01 as (select o.stream_id as pid, o.w as a, n.w as b from win o join win n on n.stream_id = o.stream_id and n.update_no = 1 where o.update_no = 0),"""
_E2 = Q.erp("select * from w01", tag="2")
_MOVED = f"with recursive {Q.root()}, {_DELTA} {_E2}, moved as (select m.*, x.d as delta, abs(m.d1 - m.d2) as gap, abs(m.d1 - m.d2 - m.cut) as cgap, least(m.d1, m.d2)::double as near, greatest(m.d1, m.d2)::double as far from members m join dist2 x on x.pid = m.stream_id where x.d is not null and exists (select 1 from w01 where w01.pid = m.stream_id and w01.a <> w01.b)),"
_ALPHA = "case when delta = 0 or (near = 0 and far > 0) then 0.0 when {gap} = 0 then 'infinity'::double else delta / (0.5 * {gap}) {close} end"
_CLOSE = "* case when far = 0 then 1 else near / far end"
_P = "case when alpha < 0.8 then 0 when alpha > 16.8 then 0.5 else (alpha - 0.8) / 32 end"

_SHIFT = f"""{_ROOT},
near as (select 1 as which, stream_id from (select stream_id, row_number() over (order by d1, stream_id) as r from members) where r <= 4
  union all select 2, stream_id from (select stream_id, row_number() over (order by d2, stream_id) as r from members) where r <= 4),
{Q.erp("select (n.which * 1000000 + n.stream_id) * 1000000 + o.stream_id as pid, o.w as a, c.w as b from near n join objects c on c.stream_id = n.stream_id, objects o", tag="3")},
psis as (select pid // 1000000000000 as which, (pid // 1000000) % 1000000 as cand_id, case when pid // 1000000000000 = 1 then d - m.d2 else m.d1 - d end as psi from dist3 join members m on m.stream_id = pid % 1000000),
cut3 as (select which, cand_id, cast(quantile_disc(psi, 0.5) as bigint) as cut from psis group by 1, 2)
select which, cand_id, round(stddev_pop(abs(cut - psi)), 3) as spread from psis join cut3 using (which, cand_id) group by which, cand_id"""

_PARTS = "select p_partkey as stream_id, cast(round(p_retailprice * 100) as bigint) as x from part"


def _level_sql(rows: str, name: str) -> str:
    """CTEs that split every node of ``rows`` (node_id, stream_id, x) on the first two of its random order."""
    return f"""{name}_r as (select *, row_number() over (partition by node_id order by {M.mixed(0, 'node_id', 'stream_id')}, stream_id) as r from {rows}),
{name}_p as (select node_id, max(case when r = 1 then stream_id end) as a_id, max(case when r = 1 then x end) as a, max(case when r = 2 then stream_id end) as b_id, max(case when r = 2 then x end) as b from {name}_r group by node_id),
{name}_d as (select t.node_id, stream_id, x, a_id, b_id, abs(x - a) - abs(x - b) as psi from {name}_r t join {name}_p p on p.node_id = t.node_id),
{name}_c as (select node_id, cast(quantile_disc(psi, 0.5) as bigint) as cut from {name}_d group by node_id),
{name} as (select d.*, cut, case when psi <= cut then 1 else 2 end as side from {name}_d d join {name}_c c on c.node_id = d.node_id)"""


SQL = {
    "q_pivot_spread_root": f"{_ROOT} select cast(s.pair as bigint) as pair, a_id, b_id, cut, round(spread, 3) as spread from spreads s join cand c on c.pair = s.pair",
    "q_root_split": f"{_ROOT} select a_id, b_id, m.cut, cast(side as bigint) as side, count(*) as n, cast(sum(d1) as bigint) as s1, cast(sum(d2) as bigint) as s2 from members m, best group by a_id, b_id, m.cut, side",
    "q_near_lists_root": f"{_ROOT} select cast(1 as bigint) as pivot, r as place, stream_id from (select stream_id, row_number() over (order by d1, stream_id) - 1 as r from members) where r < 4 union all select 2, r, stream_id from (select stream_id, row_number() over (order by d2, stream_id) - 1 as r from members) where r < 4",
    "q_pivot_shift_root": _SHIFT,
    "q_displacement_root": f"{_MOVED} x as (select stream_id, {_ALPHA.format(gap='gap', close=_CLOSE)} as alpha, {_ALPHA.format(gap='cgap', close=_CLOSE)} as centred, case when delta = 0 then 0.0 when gap = 0 then 'infinity'::double else delta / (0.5 * gap) end as plain, 2 * delta < cgap as certain from moved) select stream_id, round(alpha, 6) as printed, round(centred, 6) as centred, round(plain, 6) as plain, round({_P}, 6) as p, certain from x",
    "q_observe_root_loss": f"{_MOVED} x as (select {_ALPHA.format(gap='gap', close=_CLOSE)} as alpha from moved) select (select count(*) from objects) as n, round(sum({_P}) / (select count(*) from objects), 6) as loss from x",
    "q_audit_correctness_root": f"{_ROOT}, later as (select stream_id, w from ({Q.windows(Q.walk(Q.LINES), 20, 20)}) where update_no = 20), "
    + Q.erp("select stream_id * 2 + k as pid, w as a, case when k = 0 then best.a else best.b end as b from later, best, range(2) x(k)", tag="4")
    + ", now as (select pid // 2 as stream_id, sum(case when pid % 2 = 0 then d else -d end) as psi from dist4 group by 1) select count(*) as n, count(*) filter ((psi <= cut) = (side = 1)) as right from members join now using (stream_id)",
    "q_knn_tree_fresh": _knn_sql(None),
    "q_knn_safe_stale": _knn_sql(20),
    "q_knn_eager": _knn_sql(20),
    "q_accuracy_root_only": f"{_ROOT}, "
    + Q.erp("select q.stream_id * 100000 + o.stream_id as pid, q.w as a, o.w as b from objects q join objects o on q.stream_id <> o.stream_id where q.stream_id % 20 = 0", tag="5")
    + ", d as (select pid // 100000 as query_id, pid % 100000 as stream_id, d from dist5), truth as (select query_id, max(d) as dk, count(*) as k from (select *, row_number() over (partition by query_id order by d, stream_id) as r from d) where r <= 10 group by query_id), own as (select d.*, row_number() over (partition by query_id order by d, d.stream_id) as r from d join members q on q.stream_id = query_id join members o on o.stream_id = d.stream_id where q.side = o.side) select query_id, round(least(1.0, coalesce((select count(*) from own where own.query_id = truth.query_id and r <= 10 and d <= dk), 0)::double / k), 6) as accuracy from truth",
    "q_two_levels": f"with p as (select cast(1 as bigint) as node_id, * from ({_PARTS})), {_level_sql('p', 'l0')}, p2 as (select node_id * 2 + side - 1 as node_id, stream_id, x from l0), {_level_sql('p2', 'l1')} select node_id, a_id, b_id, cut, count(*) filter (side = 1) as n1, count(*) filter (side = 2) as n2 from (select * from l0 union all select * from l1) group by node_id, a_id, b_id, cut",
    "q_insert_update": f"select count(*) as n, round((0.75 * count(*) filter (stream_id % 5 <> 0) + count(*) filter (stream_id % 5 = 0)) / count(*), 6) as correctness from ({_STARTS})",
    "q_delete_counts": f"select count(*) filter (stream_id % 3 <> 0) as n, count(*) filter (stream_id % 3 <> 0) as both, count(*) filter (stream_id % 3 <> 0) as objects from ({_STARTS})",
    "q_cost_counts": f"select cast(2 * n * least(16, n // 2) as bigint) as select_distances, 2 * n as route_distances from (select count(*) as n from ({_STARTS}))",
    "q_knn_self_join": _knn_sql(None).replace(" where q.stream_id % 20 = 0", "").replace("rank <= 10", "rank <= 5"),
    "q_vector_tree": "with v as (select vec_id, label, list_transform(embedding, lambda x: cast(round(x::double * 1000000) as bigint)) as w from embeddings), d as (select a.vec_id as query_id, a.label as own, b.label, b.vec_id, cast(list_sum(list_transform(range(1, 65), lambda i: abs(a.w[i] - b.w[i]))) as bigint) as d from v a join v b on a.vec_id <> b.vec_id where a.vec_id % 20 = 0) select query_id, count(*) filter (label = own) as same, max(d) as farthest from (select *, row_number() over (partition by query_id order by d, vec_id) as r from d) where r <= 5 group by query_id",
}
SQL["q_confidence_rollup_levels"] = SQL["q_confidence_rollup"] = (
    "with o as (select 16 + o_custkey % 16 as leaf, case when o_orderpriority = '1-URGENT' then 1 else 0 end as u from orders), n as (select node_id, count(*) as n, 1 - sum(u) / (4 * count(*))::double as e from (select unnest([leaf, leaf // 2, leaf // 4, leaf // 8, leaf // 16]) as node_id, u from o) group by node_id), l4 as (select node_id, n, e as f from n where node_id >= 16), "
    + ", ".join(f"l{k} as (select c.node_id // 2 as node_id, cast(sum(c.n) as bigint) as n, any_value(n.e) * sum(c.n * c.f) / sum(c.n) as f from l{k + 1} c join n on n.node_id = c.node_id // 2 group by c.node_id // 2)" for k in (3, 2, 1, 0))
    + " select node_id, n, round(f, 6) as confidence from (select * from l4 union all select * from l3 union all select * from l2 union all select * from l1 union all select * from l0)"
)
QUERIES = {n: f for n, f in globals().items() if n.startswith("q_")}
