"""The experiment workloads: replays over the given tables, simulation, and their tables of measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import TreeConfig
from ..functions import migration as M
from ..functions.distance import distance
from ..operators import build, knn, metrics, model
from ..operators.replay import replay_grid
from ..plans.store import Scratch
from ..sources import series as S
from ..streaming import feed
from . import sqltext as Q
from .streams import _TRIOS, order_trios

POLICIES = ("migrate", "threshold", "eager", "frozen")
#: Two candidate pairs a node, a floor of 0.7, and partial rebuilds of a quarter of the objects at most: policies differ clearly at this point.
BASE = TreeConfig(conf_floor=0.7, max_fraction=0.25, pairs=2)


def walks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Suppliers' walks scaled to 0 to 1000 in thousandths: the stand-in for prices."""
    return S.normalise(S.integrate(S.supplier_prices(spark, sf_dir)))


def grid(spark: SparkSession, sf_dir: str, sizes: tuple[int, ...] = (50, 75), spans: tuple[int, ...] = (20, 35, 50), policies: tuple[str, ...] = POLICIES, updates: int = 100, measure: int = 20, base: TreeConfig = BASE) -> DataFrame:
    """Traces of all settings, one task each; a configuration is named policy/streams/window."""
    configs, streams = {}, {}
    for p in policies:
        for n in sizes:
            for ws in spans:
                name = f"{p}/{n}/{ws}"
                configs[name], streams[name] = base.with_(policy=p, ws=ws), n
    return replay_grid(walks(spark, sf_dir), configs, updates, measure, streams)


def _named(trace: DataFrame) -> DataFrame:
    parts = F.split("config", "/")
    return trace.withColumns({"policy": parts[0], "streams": parts[1].cast("int"), "ws": parts[2].cast("int")})


def w1_partition_1d(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Crossing share by half-gaps moved, for orders' prices as scalars."""
    bins = M.simulate(spark, order_trios(spark, sf_dir).select("id", *[F.array(x).alias(x) for x in "abs"]), 1, 3, "abs", "noise", 0.25, 8.0, "plain")
    return bins.select("bin", "trials", "crossings", F.round("p_hat", 6).alias("p_hat"), F.round("mean_alpha", 6).alias("mean_alpha"))


def window_trios(points: DataFrame, w: int) -> DataFrame:
    """(id, a, b, s): three windows that follow each other without a gap, from every ``w``-th tick of each stream on: two pivots and an object."""
    cut = S.whole_series(points).where(F.size("vs") >= 3 * w).select("stream_id", "vs", F.explode(F.expr(f"sequence(0, size(vs) - {3 * w}, {w})")).alias("at"))
    return cut.select(F.pmod(F.xxhash64("stream_id", "at"), F.lit(M.PRIME)).alias("id"), *[F.expr(f"slice(vs, at + {i * w + 1}, {w})").alias(n) for i, n in enumerate("abs")])


def w2_monte_carlo(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fitted ramps of crossing shares by window length and kind of change: suppliers' prices of 0 to 1000, and made-up changes."""
    scratch, parts = Scratch(spark, "trios"), []
    points = scratch.cut(S.normalise(S.supplier_prices(spark, sf_dir), scale=1))
    for w in (20, 35, 50):
        trios = scratch.cut(window_trios(points, w))
        for change in ("noise", "shift", "walk"):
            fit = M.fit_ramp(M.simulate(spark, trios, w, 1, change=change))
            parts.append(fit.select(F.lit(w).alias("w"), F.lit(change).alias("change"), "tau1", "tau2", "slope", "r2"))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def w3_confidence(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Confidence of the tree over updates, by window length."""
    trace = _named(grid(spark, sf_dir, (50,), updates=400, measure=1000))
    return trace.groupBy("policy", "ws").agg(F.avg("confidence").alias("mean_confidence"), F.min("confidence").alias("least_confidence"))


def w4_accuracy_by_window(spark: SparkSession, sf_dir: str) -> DataFrame:
    trace = _named(grid(spark, sf_dir, (50,), updates=400)).where("not isnan(accuracy)")
    return trace.groupBy("policy", "ws").agg(F.avg("accuracy").alias("mean_accuracy"), F.min("accuracy").alias("least_accuracy"))


def w5_accuracy_by_streams(spark: SparkSession, sf_dir: str) -> DataFrame:
    """10 to all suppliers; fewer if there are no more."""
    n = S.table(spark, sf_dir, "supplier").count()
    sizes = tuple(sorted({min(n, x) for x in (10, 25, 50, 75, 100, 300, 1000, n)}))
    trace = _named(grid(spark, sf_dir, sizes, (20,), ("threshold", "frozen"), updates=400, measure=50)).where("not isnan(accuracy)")
    return trace.groupBy("policy", "streams").agg(F.avg("accuracy").alias("mean_accuracy"))


def w6_long_run(spark: SparkSession, sf_dir: str, updates: int = 4000, measure: int = 20) -> DataFrame:
    """First measured update below 80 % accuracy, on few long streams; shorter streams are followed to their end."""
    points = S.normalise(S.integrate(S.hashed_prices(spark, sf_dir, 75)))
    configs = {f"{p}/75/20": BASE.with_(policy=p) for p in ("migrate", "threshold", "frozen")}
    trace = replay_grid(points, configs, updates, measure)
    return metrics.survival(trace).join(trace.where("not isnan(accuracy)").groupBy("config").agg(F.avg("accuracy").alias("mean_accuracy")), "config")


def w7_cost_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distances an update by policy and setting."""
    costs = metrics.average_cost(grid(spark, sf_dir, updates=200, measure=1000))
    parts = F.split("config", "/")
    return metrics.cost_table(costs.select(parts[0].alias("policy"), F.concat_ws("/", parts[1], parts[2]).alias("setting"), "per_update"))


def w7_cost_ratios(spark: SparkSession, sf_dir: str) -> DataFrame:
    costs = metrics.average_cost(grid(spark, sf_dir, (50,), updates=200, measure=1000))
    parts = F.split("config", "/")
    return metrics.cost_ratios(costs.select(parts[0].alias("policy"), F.concat_ws("/", parts[1], parts[2]).alias("setting"), "per_update"))


def w8_bound_rate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How often confidence stayed at or below accuracy."""
    return metrics.bound_rate(grid(spark, sf_dir, (50,), (20, 50), ("migrate", "threshold"), updates=400, measure=20))


def w9_sample_answers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last window of the last stream, and the most similar windows at any place of all streams."""
    history = S.history_windows(walks(spark, sf_dir), 20, 5)
    objects = history.select((F.col("stream_id") * 1_000_000 + F.col("end_tick")).alias("stream_id"), "w")
    query = objects.orderBy(F.desc("stream_id")).limit(1).select(F.col("stream_id").alias("query_id"), F.col("w").alias("q"), F.lit(5).alias("k"))
    near = knn.exact(query, objects)
    return near.select("rank", F.expr("stream_id div 1000000").alias("stream"), (F.col("stream_id") % 1_000_000).alias("end_tick"), "d")


def w10_pivot_choice(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Random against spread pivots: confidence, cost and accuracy."""
    configs = {f"{p}/50/20": BASE.with_(pivots=p) for p in ("random", "spread")} | {"all pairs/50/20": BASE.with_(pairs=None)}
    trace = replay_grid(walks(spark, sf_dir), configs, 400, 20, dict.fromkeys(configs, 50))
    return metrics.average_cost(trace).join(trace.groupBy("config").agg(F.avg("confidence").alias("mean_confidence"), F.avg(F.when(~F.isnan("accuracy"), F.col("accuracy"))).alias("mean_accuracy"), F.max("full_rebuilds").alias("full_rebuilds")), "config")


def w11_late_streams(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A fifth of the users' streams arrive one after another."""
    points = S.integrate(S.user_events(spark, sf_dir))
    starts = points.select("stream_id").distinct().select("stream_id", F.when(F.col("stream_id") % 5 == 0, 1 + F.col("stream_id") % 20).otherwise(0).alias("start"))
    trace = replay_grid(points, {p: TreeConfig(policy=p, conf_floor=0.8) for p in ("migrate", "threshold")}, 22, 5, starts=starts)
    return trace.select("config", "update_no", "n", "confidence", "accuracy", "insert")


def w12_concentrated_change(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Only suppliers of one region change: which node is rebuilt, and what stays."""
    lines = S.supplier_prices(spark, sf_dir)
    supplier, nation = S.table(spark, sf_dir, "supplier"), S.table(spark, sf_dir, "nation")
    moving = supplier.join(F.broadcast(nation), F.col("s_nationkey") == F.col("n_nationkey")).where("n_regionkey = 1").select(F.col("s_suppkey").alias("stream_id"), F.lit(1).alias("moves"))
    walk = S.integrate(lines)
    level = walk.groupBy("stream_id").agg(F.min_by("v", "tick").alias("first_v"))
    rows = walk.join(level, "stream_id").join(moving, "stream_id", "left")
    # the others keep their place: a constant series at their first value
    points = rows.select("stream_id", "tick", "ts", F.when(F.col("moves").isNull(), F.col("first_v")).otherwise(F.col("v")).alias("v"))
    trace = replay_grid(points, {p: TreeConfig(policy=p, conf_floor=0.8) for p in ("migrate", "threshold")}, 30, 10)
    return trace.groupBy("config").agg(F.max("full_rebuilds").alias("full_rebuilds"), F.max("partial_rebuilds").alias("partial_rebuilds"), F.max("moved").alias("moved"), F.avg("confidence").alias("mean_confidence"))


def w13_live(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events as a stream of files, in four parts: the versions that the tree's upkeep leaves, one for each batch."""
    scratch = Scratch(spark, "live")
    events = S.table(spark, sf_dir, "events")
    first = events.where("event_id % 4 = 0")
    points = S.to_points(first, "user_id", ("ts", "event_id"), S.hundredths("value"), "ts")
    windows = S.windows(points, 10, updates=0).select("stream_id", "w")
    config = TreeConfig(ws=10, conf_floor=0.8)
    model.save(build.construct(windows, config), f"{scratch.root}/tree", 0)
    for k in range(4):
        events.where(F.col("event_id") % 4 == k).coalesce(1).write.mode("append").parquet(f"{scratch.root}/in")
    live = feed.change_feed(feed.event_points(feed.events(spark, f"{scratch.root}/in"), "40 days"), 10)
    known = model.load(spark, f"{scratch.root}/tree").objects.select("stream_id")
    moved = live.where("op = 'M'").join(known, "stream_id", "left_semi")  # streams of the first tree; others would come in as inserts, at some jobs more a batch
    feed.run_out(feed.upkeep(moved, f"{scratch.root}/tree", config, f"{scratch.root}/state"))
    nodes = model.history(spark, f"{scratch.root}/tree")
    return nodes.groupBy("version").agg(F.count("*").alias("nodes"), F.max(F.when(F.col("node_id") == 1, F.col("confidence"))).alias("confidence"), F.max("n").alias("n"))


def w14_robustness(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One parameter moved at a time."""
    moves = [("conf_floor", x) for x in (0.5, 0.7, 0.9)] + [("min_split", x) for x in (8, 16)] + [("near", x) for x in (2, 8)] + [("form", "centred"), ("reference", "indexed"), ("benefit", "ratio"), ("candidates", "since_rebuild"), ("safe", True), ("pairs", 4), ("pairs", None), ("tau1", 0.4), ("tau1", 1.6), ("tau2", 8.0), ("slope", 1 / 16), ("slope", 1 / 64), ("max_fraction", 0.5), ("max_fraction", 1.0)]
    configs = {f"{k}={v}": BASE.with_(**{k: v}) for k, v in moves}
    trace = replay_grid(walks(spark, sf_dir), configs, 100, 20, dict.fromkeys(configs, 50))
    return metrics.average_cost(trace).join(trace.groupBy("config").agg(F.avg("confidence").alias("mean_confidence"), F.avg(F.when(~F.isnan("accuracy"), F.col("accuracy"))).alias("mean_accuracy")), "config")


def w15_scale(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shape of a tree over every part's first prices: streams grow with the tables."""
    w = S.windows(S.part_prices(spark, sf_dir), 8, updates=0).select("stream_id", "w")
    return model.shape(build.construct(w, TreeConfig(ws=8, pairs=4, local_cap=5_000)).nodes)


def w16_label_purity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How often the nearest vector has the query's label."""
    v = S.vectors(spark, sf_dir)
    queries = v.where("stream_id % 20 = 0").select(F.col("stream_id").alias("query_id"), F.col("w").alias("q"), F.lit(1).alias("k"), F.col("label").alias("own"))
    near = knn.exact(queries, v.select("stream_id", "w"), TreeConfig(metric="l1"))
    return near.join(v.select("stream_id", "label"), "stream_id").join(queries.select("query_id", "own"), "query_id").groupBy("own").agg(F.avg((F.col("label") == F.col("own")).cast("double")).alias("purity"), F.count("*").alias("n"))


def m_calibration(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Predicted against observed crossing at the root, ten updates on, by displacement."""
    from .trees import _root

    _, members, chosen = _root(spark, sf_dir)
    w = S.windows(S.integrate(S.supplier_prices(spark, sf_dir)), 20, updates=10).where("update_no in (0, 10)")
    c = S.changes(w).select("stream_id", distance("w_old", "w_new").alias("delta"), "w_new")
    rows = members.join(c, "stream_id").join(chosen, "node_id").select("side", "cut", M.displacement("delta", "d1", "d2").alias("alpha"), (distance("w_new", "a") - distance("w_new", "b")).alias("psi"))
    bins = metrics.calibration(rows.select("alpha", M.p_cross("alpha").alias("p"), (M.side("psi", "cut") != F.col("side")).alias("crossed")), 2.0)
    return bins.select("bin", "rows", F.round("predicted", 6).alias("predicted"), F.round("observed", 6).alias("observed"))


def m_deferral(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.deferral(grid(spark, sf_dir, (50,), (20,), ("migrate", "threshold"), 200, 1000))


def m_ledger(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.ledger(grid(spark, sf_dir, (50,), (20,), POLICIES, 200, 1000))


def _u(k: int) -> str:
    return M.mixed(3 + k, "id", "cast(0 as bigint)")


_ALPHA = "case when delta = 0 or (least(d1, d2) = 0 and greatest(d1, d2) > 0) then 0.0 when d1 = d2 then 'infinity'::double else delta / (0.5 * abs(d1 - d2)) * case when greatest(d1, d2) = 0 then 1 else least(d1, d2)::double / greatest(d1, d2) end end"
SQL: dict[str, str] = {
    "w1_partition_1d": f"""with u as (select a, b, s, cast(pow(2, {_u(4)} % 11) as bigint) as scale, {_u(6)} as noise from ({_TRIOS})),
m as (select a, b, s, s + noise % (2 * scale + 1) - scale as t from u),
d as (select abs(s - a) as sa, abs(s - b) as sb, abs(t - a) as ta, abs(t - b) as tb, abs(s - t) as st from m),
x as (select least(8.0::double, case when st = 0 then 0.0 when sa = sb then 'infinity'::double else st / (0.5 * abs(sa - sb)) end) as alpha, case when (sa <= sb) <> (ta <= tb) then 1 else 0 end as crossed from d)
select cast(floor(alpha / 0.25) as bigint) as bin, count(*) as trials, cast(sum(crossed) as bigint) as crossings, round(avg(crossed), 6) as p_hat, round(avg(alpha), 6) as mean_alpha from x group by 1""",
    "w16_label_purity": "with v as (select vec_id, label, list_transform(embedding, lambda x: cast(round(x::double * 1000000) as bigint)) as w from embeddings), d as (select a.vec_id as query_id, a.label as own, b.label, b.vec_id, list_sum(list_transform(range(1, 65), lambda i: abs(a.w[i] - b.w[i]))) as d from v a join v b on a.vec_id <> b.vec_id where a.vec_id % 20 = 0) select own, avg(case when label = own then 1.0::double else 0.0 end) as purity, count(*) as n from (select *, row_number() over (partition by query_id order by d, vec_id) as r from d) where r = 1 group by own",
    "m_calibration": f"with recursive {Q.root()}, later as (select stream_id, w from ({Q.windows(Q.walk(Q.LINES), 20, 10)}) where update_no = 10), "
    + Q.erp("select l.stream_id * 3 + k as pid, l.w as a, case k when 0 then best.a when 1 then best.b else o.w end as b from later l join objects o using (stream_id), best, range(3) x(k)", tag="6")
    + f", now as (select pid // 3 as stream_id, sum(case pid % 3 when 0 then d when 1 then -d end) as psi, max(case when pid % 3 = 2 then d end) as delta from dist6 group by 1), x as (select {_ALPHA} as alpha, (psi <= cut) <> (side = 1) as crossed from members join now using (stream_id)), p as (select *, case when alpha < 0.8 then 0 when alpha > 16.8 then 0.5 else (alpha - 0.8) / 32 end as p from x) select cast(floor(least(alpha, 40.0) / 2.0) as bigint) as bin, count(*) as rows, round(avg(p), 6) as predicted, round(avg(case when crossed then 1.0 else 0.0 end), 6) as observed from p group by 1",
}
QUERIES = {n: f for n, f in globals().items() if n[:2] in ("w1", "w2", "w3", "w4", "w5", "w6", "w7", "w8", "w9", "m_") and callable(f)}
