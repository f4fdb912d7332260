"""Queries over points, windows, changes and distances."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import TreeConfig
from ..functions import distance as D
from ..functions import migration as M
from ..operators import knn
from ..sources import series as S
from . import sqltext as Q


def _long(df: DataFrame, *names: str) -> DataFrame:
    return df.withColumns({n: F.col(n).cast("long") for n in names})


def q_points_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    return S.supplier_prices(spark, sf_dir).select("stream_id", "tick", "v")


def q_points_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return S.user_events(spark, sf_dir).select("stream_id", "tick", "v")


def q_points_hashed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return S.hashed_prices(spark, sf_dir, 75).select("stream_id", "tick", "v")


def q_points_nation_week(spark: SparkSession, sf_dir: str) -> DataFrame:
    return S.nation_weeks(spark, sf_dir).select("stream_id", "tick", "v")


def q_normalised(spark: SparkSession, sf_dir: str) -> DataFrame:
    return S.normalise(S.user_events(spark, sf_dir)).select("stream_id", "tick", "v")


def q_normalised_global(spark: SparkSession, sf_dir: str) -> DataFrame:
    return S.normalise(S.user_events(spark, sf_dir), scope="global").select("stream_id", "tick", "v")


def q_walk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return S.integrate(S.supplier_prices(spark, sf_dir)).select("stream_id", "tick", "v")


def _window_rows(spark: SparkSession, sf_dir: str, ws: int) -> DataFrame:
    w = S.windows(S.supplier_prices(spark, sf_dir), ws)
    return _long(w.select("update_no", "stream_id", "area", F.col("w")[0].alias("first_v"), F.element_at("w", -1).alias("last_v")), "update_no")


def q_windows_ws20(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _window_rows(spark, sf_dir, 20)


def q_windows_ws35(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _window_rows(spark, sf_dir, 35)


def q_windows_ws50(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _window_rows(spark, sf_dir, 50)


def q_windows_framed(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = S.framed_windows(S.supplier_prices(spark, sf_dir), 20)
    return _long(w.select("update_no", "stream_id", "area", F.col("w")[0].alias("first_v"), F.element_at("w", -1).alias("last_v")), "update_no")


def q_windows_history(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = S.history_windows(S.user_events(spark, sf_dir), 20, 5)
    return w.select("stream_id", "end_tick", D.area("w").alias("area"))


def q_expired(spark: SparkSession, sf_dir: str) -> DataFrame:
    return S.expire(S.user_events(spark, sf_dir), 20).groupBy("stream_id").agg(F.count("*").alias("n"), F.sum("v").alias("s"), F.min("tick").alias("least"))


def q_changes(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = S.changes(S.windows(S.supplier_prices(spark, sf_dir), 20))
    return _long(c.select("update_no", "stream_id", "op", D.area("w_old").alias("area_old"), D.area("w_new").alias("area_new"), D.area_gap("w_old", "w_new").alias("gap")), "update_no")


def q_window_variance(spark: SparkSession, sf_dir: str) -> DataFrame:
    return S.window_variance(S.user_events(spark, sf_dir), 20).select("stream_id", "tick", F.round(F.col("var") / 1e4, 3).alias("var"))


def _user_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return S.windows(S.user_events(spark, sf_dir), 20, updates=0).select("stream_id", "w")


def _pairs(w: DataFrame) -> DataFrame:
    """Each object whose id is divisible by 20 beside every other object, in blocks."""
    queries = w.where("stream_id % 20 = 0").select(F.col("stream_id").alias("a_id"), F.col("w").alias("a"))
    return knn.against_all(queries, w.select(F.col("stream_id").alias("b_id"), F.col("w").alias("b")), "a_id").where("a_id <> b_id")


def q_area_bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _pairs(_user_windows(spark, sf_dir)).select("a_id", "b_id", D.bounds("a", "b").alias("x")).select("a_id", "b_id", F.col("x.lo").alias("lo"), F.col("x.hi").alias("hi"))


def q_erp_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _pairs(_user_windows(spark, sf_dir)).select("a_id", "b_id", D.erp("a", "b").alias("d"))


def q_erp_sql_form(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = _user_windows(spark, sf_dir)
    return knn.all_pairs_sql(w.where("stream_id % 20 = 0"), w)


def q_erp_unequal(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = S.whole_series(S.customer_orders(spark, sf_dir)).select("stream_id", F.col("vs").alias("w"))
    return knn.every_pair(w)


def q_erp_consecutive(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = S.changes(S.windows(S.integrate(S.supplier_prices(spark, sf_dir)), 20))
    return _long(c.select("update_no", "stream_id", D.erp("w_old", "w_new").alias("d")), "update_no")


def q_metric_l1_l2(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _pairs(_user_windows(spark, sf_dir)).select("a_id", "b_id", D.distance("a", "b", "l1").alias("l1"), F.round(D.distance("a", "b", "l2"), 4).alias("l2"))


def _start_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The first window of each walk: only the points in it are ordered, the means are still those of whole streams."""
    return S.windows(S.integrate(*S.supplier_starts(spark, sf_dir, 20)), 20, updates=0).select("stream_id", "w")


def _queries(objects: DataFrame, k: int, step: int = 20) -> DataFrame:
    return objects.where(F.col("stream_id") % step == 0).select(F.col("stream_id").alias("query_id"), F.col("w").alias("q"), F.lit(k).alias("k"))


def q_knn_exact(spark: SparkSession, sf_dir: str) -> DataFrame:
    objects = _start_windows(spark, sf_dir)
    return _long(knn.exact(_queries(objects, 10), objects), "rank")


def q_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = _user_windows(spark, sf_dir)
    queries = w.where("stream_id % 20 = 0").select(F.col("stream_id").alias("query_id"), F.col("w").alias("q"))
    return knn.within(queries, w, 45_000)


def q_step_1d(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Step model over account balances between two fixed pivots."""
    c = S.table(spark, sf_dir, "customer").select("c_custkey", S.hundredths("c_acctbal").alias("x"))
    d = c.select("c_custkey", F.abs(F.col("x") - 100_000).alias("d1"), F.abs(F.col("x") - 700_000).alias("d2"), ((F.col("c_custkey") % 50) * 10_000).alias("delta"))
    return d.select("c_custkey", M.p_step("delta", "d1", "d2").alias("p"), M.p_step("delta", "d1", "d2", 5_000, "signed").alias("p_signed"))


def q_ramp(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The ramp at the orders' prices, 25 000 to the half-gap."""
    moved = S.table(spark, sf_dir, "orders").groupBy((F.floor(F.col("o_totalprice") / 250) / 100).alias("alpha")).agg(F.count("*").alias("n"))
    return moved.select(F.round("alpha", 2).alias("alpha"), "n", F.round(M.p_cross("alpha"), 9).alias("p"))


def order_trios(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(id, a, b, s): prices of three orders that follow each other, by fives of hundreds: two pivots and an object."""
    key, price = F.col("o_orderkey"), F.floor(F.col("o_totalprice") / 500)
    rows = S.table(spark, sf_dir, "orders").groupBy(F.expr("o_orderkey div 3").alias("id"))
    return rows.agg(*[F.max(F.when(key % 3 == i, price)).alias(n) for i, n in enumerate("abs")]).where("a is not null and b is not null and s is not null")


def q_mc_1d(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One-dimensional crossing of orders' prices by half-gaps moved: a step at 1."""
    rows = order_trios(spark, sf_dir).withColumn("move", F.expr(f"{M.mixed(5, 'id', 'cast(4 as bigint)')} % 1001 * 2 - 1000"))
    d = rows.select(F.abs(F.col("s") - F.col("a")).alias("d1"), F.abs(F.col("s") - F.col("b")).alias("d2"), F.abs(F.col("s") + F.col("move") - F.col("a")).alias("e1"), F.abs(F.col("s") + F.col("move") - F.col("b")).alias("e2"), F.abs("move").alias("delta"))
    within = d.where("d1 <> d2 and delta <= 4 * abs(d1 - d2)").select(F.floor(4 * F.col("delta") / F.abs(F.col("d1") - F.col("d2"))).alias("bin"), ((F.col("d1") <= F.col("d2")) != (F.col("e1") <= F.col("e2"))).cast("int").alias("crossed"))
    return within.groupBy("bin").agg(F.count("*").alias("trials"), F.sum("crossed").cast("long").alias("crossings"))


def q_sub_window_knn(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Queries shorter than the windows, by their best place."""
    w = _user_windows(spark, sf_dir)
    queries = w.where("stream_id % 20 = 0").select(F.col("stream_id").alias("query_id"), F.expr("slice(w, 4, 8)").alias("q"))
    return _long(knn.best_sub_windows(queries, w, 3, TreeConfig(metric="l1")).select("query_id", "rank", "stream_id", "d"), "rank")


_NATION = """
select c_nationkey as stream_id, row_number() over (partition by c_nationkey order by week) - 1 as tick, last_value(v ignore nulls) over (partition by c_nationkey order by week rows unbounded preceding) as v from (
  select g.c_nationkey, g.week, s.v from (select c_nationkey, unnest(generate_series(min(week), max(week), interval 7 days))::date as week from sums group by c_nationkey) g
  left join sums s on s.c_nationkey = g.c_nationkey and s.week = g.week)
"""
_SUMS = "with sums as (select cast(c_nationkey as bigint) as c_nationkey, date_trunc('week', o_orderdate)::date as week, cast(sum(cast(round(o_totalprice * 100) as bigint)) as bigint) as v from orders join customer on o_custkey = c_custkey group by 1, 2)"


def _windows_sql(ws: int) -> str:
    return f"select update_no, stream_id, cast(list_sum(w) as bigint) as area, w[1] as first_v, w[{ws}] as last_v from ({Q.windows(Q.LINES, ws)})"


_USERS = f"select stream_id, w from ({Q.windows(Q.EVENTS, 20, 0)})"


def _pair_sql(objects: str, some: str = " where a.stream_id % 20 = 0") -> str:
    return f"select a.stream_id * 100000 + b.stream_id as pid, a.w as a, b.w as b from ({objects}) a join ({objects}) b on a.stream_id <> b.stream_id{some}"


_ORDERS = "select o_custkey as stream_id, list(cast(round(o_totalprice * 100) as bigint) order by o_orderdate, o_orderkey) as w from orders group by o_custkey"
_STARTS = Q.windows(Q.walk(Q.LINES), 20, 0)
_TRIOS = "select id, a, b, s from (select o_orderkey // 3 as id, " + ", ".join(f"max(cast(floor(o_totalprice / 500) as bigint)) filter (o_orderkey % 3 = {i}) as {n}" for i, n in enumerate("abs")) + " from orders group by 1) where a is not null and b is not null and s is not null"

SQL = {
    "q_points_lineitem": Q.LINES,
    "q_points_events": Q.EVENTS,
    "q_points_hashed": "select l_orderkey % 75 as stream_id, row_number() over (partition by l_orderkey % 75 order by l_shipdate, l_orderkey, l_linenumber, l_partkey, l_extendedprice) - 1 as tick, cast(round(l_extendedprice * 100) as bigint) as v from lineitem",
    "q_points_nation_week": f"{_SUMS} {_NATION}",
    "q_normalised": f"select stream_id, tick, case when hi = lo then 0 else ((v - lo) * 2000000 + (hi - lo)) // (2 * (hi - lo)) end as v from (select *, min(v) over (partition by stream_id) as lo, max(v) over (partition by stream_id) as hi from ({Q.EVENTS}))",
    "q_normalised_global": f"select stream_id, tick, ((v - lo) * 2000000 + (hi - lo)) // (2 * (hi - lo)) as v from (select *, min(v) over () as lo, max(v) over () as hi from ({Q.EVENTS}))",
    "q_walk": Q.walk(Q.LINES),
    "q_windows_ws20": _windows_sql(20),
    "q_windows_ws35": _windows_sql(35),
    "q_windows_ws50": _windows_sql(50),
    "q_windows_framed": _windows_sql(20),
    "q_windows_history": f"select stream_id, update_no + 19 as end_tick, cast(list_sum(w) as bigint) as area from ({Q.windows(Q.EVENTS, 20)}) where update_no % 5 = 0",
    "q_expired": f"select stream_id, count(*) as n, cast(sum(v) as bigint) as s, min(tick) as least from (select *, max(tick) over (partition by stream_id) as last_tick from ({Q.EVENTS})) where tick > last_tick - 20 group by stream_id",
    "q_changes": f"select * from (select update_no, stream_id, 'M' as op, lag(area) over x as area_old, area as area_new, abs(area - lag(area) over x) as gap from (select update_no, stream_id, cast(list_sum(w) as bigint) as area from ({Q.windows(Q.LINES, 20)})) window x as (partition by stream_id order by update_no)) where area_old is not null",
    "q_window_variance": f"select stream_id, tick, round(var_pop(v) over (partition by stream_id order by tick rows between 19 preceding and current row) / 1e4, 3) as var from ({Q.EVENTS})",
    "q_area_bounds": f"select pid // 100000 as a_id, pid % 100000 as b_id, cast(abs(list_sum(a) - list_sum(b)) as bigint) as lo, cast(list_sum(list_transform(range(1, 21), lambda i: abs(a[i] - b[i]))) as bigint) as hi from ({_pair_sql(_USERS)})",
    "q_erp_pairs": f"with recursive {Q.erp(_pair_sql(_USERS))} select pid // 100000 as a_id, pid % 100000 as b_id, d from dist",
    "q_erp_sql_form": f"with recursive {Q.erp(_pair_sql(_USERS))} select pid // 100000 as a_id, pid % 100000 as b_id, d from dist",
    "q_erp_unequal": f"with recursive {Q.erp(_pair_sql(_ORDERS, ''))} select pid // 100000 as a_id, pid % 100000 as b_id, d from dist",
    "q_erp_consecutive": f"with recursive win as ({Q.windows(Q.walk(Q.LINES), 20)}), {Q.erp('select n.stream_id * 100000 + n.update_no as pid, o.w as a, n.w as b from win n join win o on n.stream_id = o.stream_id and n.update_no = o.update_no + 1')} select pid % 100000 as update_no, pid // 100000 as stream_id, d from dist",
    "q_metric_l1_l2": f"select pid // 100000 as a_id, pid % 100000 as b_id, cast(list_sum(list_transform(range(1, 21), lambda i: abs(a[i] - b[i]))) as bigint) as l1, round(sqrt(list_sum(list_transform(range(1, 21), lambda i: cast((a[i] - b[i]) * (a[i] - b[i]) as double)))), 4) as l2 from ({_pair_sql(_USERS)})",
    "q_knn_exact": f"with recursive objects as ({_STARTS}), {Q.erp('select q.stream_id * 100000 + o.stream_id as pid, q.w as a, o.w as b from objects q join objects o on q.stream_id <> o.stream_id where q.stream_id % 20 = 0')} select query_id, rank, stream_id, d from (select pid // 100000 as query_id, pid % 100000 as stream_id, d, row_number() over (partition by pid // 100000 order by d, pid % 100000) as rank from dist) where rank <= 10",
    "q_range": f"with recursive {Q.erp(_pair_sql(_USERS))} select pid // 100000 as query_id, pid % 100000 as stream_id, d from dist where d <= 45000",
    "q_step_1d": "select c_custkey, case when delta <= abs(d1 - d2) / 2 then 0.0 else 0.5 end::double as p, case when delta <= abs(d1 - d2 - 5000) / 2 then 0.0 else 0.5 end::double as p_signed from (select c_custkey, abs(x - 100000) as d1, abs(x - 700000) as d2, (c_custkey % 50) * 10000 as delta from (select c_custkey, cast(round(c_acctbal * 100) as bigint) as x from customer))",
    "q_ramp": "select round(alpha, 2) as alpha, n, round(case when alpha < 0.8 then 0 when alpha > 16.8 then 0.5 else (alpha - 0.8) / 32 end, 9) as p from (select floor(o_totalprice / 250) / 100 as alpha, count(*) as n from orders group by 1)",
    "q_mc_1d": f"select cast(floor(4 * delta / abs(d1 - d2)) as bigint) as bin, count(*) as trials, cast(sum(case when (d1 <= d2) <> (e1 <= e2) then 1 else 0 end) as bigint) as crossings from (select abs(s - a) as d1, abs(s - b) as d2, abs(s + move - a) as e1, abs(s + move - b) as e2, abs(move) as delta from (select *, {M.mixed(5, 'id', 'cast(4 as bigint)')} % 1001 * 2 - 1000 as move from ({_TRIOS}))) where d1 <> d2 and delta <= 4 * abs(d1 - d2) group by 1",
    "q_sub_window_knn": f"with objects as (select * from ({_USERS})), parts as (select q.stream_id as query_id, o.stream_id, cast(list_sum(list_transform(range(1, 9), lambda i: abs(q.w[i + 3] - o.w[i + a]))) as bigint) as d from objects q, objects o, range(0, 13) t(a) where q.stream_id % 20 = 0) select query_id, rank, stream_id, d from (select query_id, stream_id, min(d) as d, row_number() over (partition by query_id order by min(d), stream_id) as rank from parts group by query_id, stream_id) where rank <= 3",
}
QUERIES = {n: f for n, f in globals().items() if n.startswith("q_")}
