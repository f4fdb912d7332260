"""Operators around the methods: joins, aggregates, windows, sets, top-k, scalar functions, and streams drained to tables."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..sources import series as S
from ..streaming import feed


def _t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return S.table(spark, sf_dir, name)


def q_join_inner(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines by nation and region of their supplier: a star join on tables whose size doesn't grow with the lines."""
    star = _t(spark, sf_dir, "supplier").join(_t(spark, sf_dir, "nation"), F.col("s_nationkey") == F.col("n_nationkey")).join(_t(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    lines = _t(spark, sf_dir, "lineitem").select("l_suppkey", S.hundredths("l_extendedprice").alias("v"))
    return lines.join(star, F.col("l_suppkey") == F.col("s_suppkey")).groupBy("r_name", "n_name").agg(F.count("*").alias("n"), F.sum("v").alias("s"))


def q_join_left(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = _t(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.count("*").alias("n"))
    return _t(spark, sf_dir, "customer").join(orders, F.col("c_custkey") == F.col("o_custkey"), "left").select("c_custkey", F.coalesce("n", F.lit(0)).alias("n"))


def q_join_full(spark: SparkSession, sf_dir: str) -> DataFrame:
    a = _t(spark, sf_dir, "events").groupBy("user_id").agg(F.count("*").alias("a"))
    b = _t(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), F.col("c_mktsegment").alias("b"))
    return a.join(b, "user_id", "full")


def q_join_semi(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _t(spark, sf_dir, "documents").join(_t(spark, sf_dir, "labels").where("quality = 1"), "doc_id", "left_semi").select("doc_id", "lang")


def q_join_anti(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _t(spark, sf_dir, "documents").join(_t(spark, sf_dir, "labels"), "doc_id", "left_anti").select("doc_id", "source")


def as_of(left: DataFrame, right: DataFrame, by: str, at: str, value: str) -> DataFrame:
    """``left`` (by, at) with the latest ``value`` of ``right`` (by, at, value) at or before each time: one sort of both together, no range join."""
    both = right.select(by, at, F.col(value), F.lit(0).alias("asks")).unionByName(left.select(by, at, F.lit(None).cast(right.schema[value].dataType).alias(value), F.lit(1).alias("asks")))
    w = Window.partitionBy(by).orderBy(at, "asks").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last(value, ignorenulls=True).over(w)).where("asks = 1").drop("asks")


def q_join_asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each user's last value by noon of every third day."""
    e = _t(spark, sf_dir, "events")
    right = e.select("user_id", F.unix_micros(S.instant("ts")).alias("at"), S.hundredths("value").alias("v")).groupBy("user_id", "at").agg(F.max("v").alias("v"))
    left = e.select("user_id").distinct().withColumn("day", F.explode(F.sequence(F.lit(0), F.lit(27), F.lit(3)))).select("user_id", ((F.unix_seconds(F.lit("2024-01-01 12:00:00").cast("timestamp")) + F.col("day") * 86400) * 1_000_000).alias("at"))
    return as_of(left, right, "user_id", "at", "v").select("user_id", "at", "v")


def q_join_interval(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of events of two types of one user within six hours, by time bins that neighbours share."""
    e = _t(spark, sf_dir, "events").select("event_id", "user_id", "event_type", F.unix_seconds(S.instant("ts")).alias("s"))
    wide = 21600
    a = e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("a_id"), F.col("s").alias("sa"), F.floor(F.col("s") / wide).alias("bin"))
    b = e.where("event_type <> 'click'").select("user_id", F.col("event_id").alias("b_id"), F.col("s").alias("sb"), F.explode(F.array(F.floor(F.col("s") / wide), F.floor(F.col("s") / wide) - 1)).alias("bin"))
    return a.join(b, ["user_id", "bin"]).where((F.col("sb") >= F.col("sa")) & (F.col("sb") - F.col("sa") <= wide)).groupBy("user_id").agg(F.count("*").alias("n"))


def q_join_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts by price bands: a theta join on a band table of ten rows."""
    bands = spark.range(10).select(F.col("id").alias("band"), (90_000 + F.col("id") * 12_000).alias("lo"), (102_000 + F.col("id") * 12_000).alias("hi"))
    parts = _t(spark, sf_dir, "part").select("p_partkey", S.hundredths("p_retailprice").alias("v"))
    return parts.join(F.broadcast(bands), (F.col("v") >= F.col("lo")) & (F.col("v") < F.col("hi"))).groupBy("band").agg(F.count("*").alias("n"), F.sum("v").alias("s"))


def _located(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _t(spark, sf_dir, "supplier").join(F.broadcast(_t(spark, sf_dir, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).select("n_regionkey", "n_name", "s_suppkey")


def q_agg_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _located(spark, sf_dir).rollup("n_regionkey", "n_name").agg(F.count("*").alias("n"))


def q_agg_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _t(spark, sf_dir, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum(S.hundredths("l_quantity")).alias("s"))


def q_agg_gsets(spark: SparkSession, sf_dir: str) -> DataFrame:
    _t(spark, sf_dir, "documents").createOrReplaceTempView("gset_documents")
    return spark.sql("select lang, source, count(*) as n from gset_documents group by grouping sets ((lang), (source), ())")


def q_agg_pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _t(spark, sf_dir, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["O", "F"]).agg(F.count(F.lit(1)))


def q_agg_unpivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _t(spark, sf_dir, "labels").unpivot("doc_id", ["quality", "toxic"], "label", "mark").groupBy("label", F.col("mark").cast("long").alias("mark")).agg(F.count("*").alias("n"))


def q_agg_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _t(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_suppkey").alias("suppliers"), F.countDistinct("l_partkey").alias("parts"), F.count("*").alias("n")).where("n > 10")


def q_agg_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = F.col("l_extendedprice")
    return _t(spark, sf_dir, "lineitem").groupBy("l_linestatus").agg(
        F.round(F.stddev_pop(v), 4).alias("sd"), F.round(F.var_pop("l_quantity"), 6).alias("var"), F.round(F.corr("l_quantity", v), 6).alias("r"), F.round(F.regr_slope(v, "l_quantity"), 4).alias("slope"),
        F.expr("percentile_disc(0.5) within group (order by l_quantity)").alias("mid"), F.max_by("l_orderkey", F.struct("l_extendedprice", "l_orderkey")).alias("dearest"), F.bool_and(F.col("l_discount") <= 0.1).alias("small"), F.count_if(F.col("l_tax") > 0.04).alias("taxed"),
    )


def q_win_rank(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("p_brand").orderBy("p_size")
    return _t(spark, sf_dir, "part").select("p_partkey", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("dr"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


def q_win_ntile(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("s_nationkey").orderBy("s_suppkey")
    return _t(spark, sf_dir, "supplier").select("s_suppkey", F.ntile(3).over(w).cast("long").alias("third"))


def q_win_lag(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("stream_id").orderBy("tick")
    p = S.user_events(spark, sf_dir)
    return p.select("stream_id", "tick", (F.col("v") - F.lag("v", 1, 0).over(w)).alias("step"), F.lead("v").over(w).alias("next_v"), F.nth_value("v", 2).over(w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("second_v"))


def q_win_frames(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = S.user_events(spark, sf_dir).withColumn("sec", F.unix_seconds("ts"))
    rows = Window.partitionBy("stream_id").orderBy("tick").rowsBetween(-4, 0)
    day = Window.partitionBy("stream_id").orderBy("sec").rangeBetween(-86400, 0)
    return p.select("stream_id", "tick", F.sum("v").over(rows).alias("last5"), F.sum("v").over(day).alias("last_day"), F.max("v").over(rows.rowsBetween(Window.unboundedPreceding, 0)).alias("top"))


def q_set_union(spark: SparkSession, sf_dir: str) -> DataFrame:
    a = _t(spark, sf_dir, "supplier").select(F.col("s_nationkey").cast("long").alias("k"))
    return a.unionByName(_t(spark, sf_dir, "customer").select(F.col("c_nationkey").cast("long").alias("k"))).distinct()


def q_set_intersect(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = _t(spark, sf_dir, "lineitem")
    return lines.where("l_returnflag = 'R'").select("l_partkey").intersect(lines.where("l_returnflag = 'A'").select("l_partkey"))


def q_set_except(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = _t(spark, sf_dir, "lineitem")
    return lines.select("l_suppkey", "l_returnflag").where("l_quantity > 40").exceptAll(lines.select("l_suppkey", "l_returnflag").where("l_quantity > 45"))


def q_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _t(spark, sf_dir, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25).select("o_orderkey", S.hundredths("o_totalprice").alias("v"))


def q_topk_group(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return _t(spark, sf_dir, "orders").withColumn("r", F.row_number().over(w)).where("r <= 3").select("o_orderpriority", F.col("r").cast("long").alias("r"), "o_orderkey")


def q_json_props(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = _t(spark, sf_dir, "events").select("event_type", F.from_json("props", "map<string,int>").alias("m"))
    return e.groupBy("event_type").agg(F.sum(F.col("m")["k"].cast("long")).alias("s"), F.count("*").alias("n"))


def q_strings(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = _t(spark, sf_dir, "part")
    return p.select("p_partkey", F.upper("p_brand").alias("b"), F.length("p_name").cast("long").alias("len"), F.concat_ws("-", F.lower("p_type"), F.lpad(F.col("p_size").cast("string"), 4, "0")).alias("tag"), F.regexp_replace("p_brand", "[0-9]+", "#").alias("shape"), F.col("p_type").like("%E%").alias("has_e"))


def q_dates(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = _t(spark, sf_dir, "orders")
    return o.select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.datediff(F.col("o_orderdate").cast("date"), F.lit("1992-01-01").cast("date")).cast("long").alias("days"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM").alias("ym"), F.weekday("o_orderdate").cast("long").alias("wd"))


def q_arrays(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = _t(spark, sf_dir, "embeddings").select("vec_id", F.expr("transform(embedding, x -> cast(round(cast(x as double) * 1000000) as bigint))").alias("w"))
    return v.select("vec_id", F.array_max("w").alias("hi"), F.array_min("w").alias("lo"), F.aggregate("w", F.lit(0).cast("long"), lambda s, x: s + x).alias("s"), F.size(F.filter("w", lambda x: x > 0)).cast("long").alias("pos"), F.element_at(F.array_sort("w"), 32).alias("mid"), F.exists("w", lambda x: x > 300000).alias("peak"))


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return feed.events(spark, f"{sf_dir}/events.parque[t]")


def _name() -> str:
    return f"drained_{uuid.uuid4().hex[:12]}"


def q_stream_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return feed.drained(feed.tumbling(_events(spark, sf_dir)), _name(), "complete")


def q_stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return feed.drained(feed.sliding(_events(spark, sf_dir)), _name(), "complete")


def q_stream_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    return feed.drained(feed.sessions(_events(spark, sf_dir)), _name(), "complete")


def q_stream_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return feed.drained(feed.event_points(_events(spark, sf_dir)).select("stream_id", "seq", "v"), _name())


def q_stream_changes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last twenty values of each user after all events."""
    out = feed.drained(feed.change_feed(feed.event_points(_events(spark, sf_dir)), 20), _name())
    return out.select("stream_id", "op", F.expr("aggregate(w_new, cast(0 as bigint), (s, x) -> s + x)").alias("area"), F.element_at("w_new", -1).alias("last_v"))


_V = "cast(round(value * 100) as bigint)"
_EV = f"select user_id as stream_id, row_number() over (partition by user_id order by ts, event_id) - 1 as tick, {_V} as v, cast(floor(epoch(ts)) as bigint) as sec from events"
SQL = {
    "q_join_inner": "select r_name, n_name, count(*) as n, cast(sum(cast(round(l_extendedprice * 100) as bigint)) as bigint) as s from lineitem join supplier on l_suppkey = s_suppkey join nation on s_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by 1, 2",
    "q_join_left": "select c_custkey, count(o_orderkey) as n from customer left join orders on c_custkey = o_custkey group by 1",
    "q_join_full": "select coalesce(a.user_id, c_custkey) as user_id, a, c_mktsegment as b from (select user_id, count(*) as a from events group by 1) a full join customer on a.user_id = c_custkey",
    "q_join_semi": "select doc_id, lang from documents where doc_id in (select doc_id from labels where quality = 1)",
    "q_join_anti": "select doc_id, source from documents where doc_id not in (select doc_id from labels)",
    "q_join_asof": f"with r as (select user_id, epoch_us(ts) as at, max({_V}) as v from events group by 1, 2), l as (select user_id, (epoch(timestamp '2024-01-01 12:00:00')::bigint + d * 86400) * 1000000 as at from (select distinct user_id from events), range(0, 28, 3) t(d)) select l.user_id, l.at, r.v from l asof left join r on l.user_id = r.user_id and l.at >= r.at",
    "q_join_interval": "select a.user_id, count(*) as n from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type <> 'click' and floor(epoch(b.ts)) >= floor(epoch(a.ts)) and floor(epoch(b.ts)) - floor(epoch(a.ts)) <= 21600 group by 1",
    "q_join_range": "select band, count(*) as n, cast(sum(v) as bigint) as s from (select cast(round(p_retailprice * 100) as bigint) as v from part) join (select i as band, 90000 + i * 12000 as lo, 102000 + i * 12000 as hi from range(10) t(i)) on v >= lo and v < hi group by 1",
    "q_agg_rollup": "select n_regionkey, n_name, count(*) as n from supplier join nation on s_nationkey = n_nationkey group by rollup (n_regionkey, n_name)",
    "q_agg_cube": "select l_returnflag, l_linestatus, count(*) as n, cast(sum(cast(round(l_quantity * 100) as bigint)) as bigint) as s from lineitem group by cube (l_returnflag, l_linestatus)",
    "q_agg_gsets": "select lang, source, count(*) as n from documents group by grouping sets ((lang), (source), ())",
    "q_agg_pivot": "select l_returnflag, nullif(count(*) filter (l_linestatus = 'O'), 0) as \"O\", nullif(count(*) filter (l_linestatus = 'F'), 0) as \"F\" from lineitem group by 1",
    "q_agg_unpivot": "select 'quality' as label, cast(quality as bigint) as mark, count(*) as n from labels group by 2 union all select 'toxic', cast(toxic as bigint), count(*) from labels group by 2",
    "q_agg_distinct": "select l_returnflag, count(distinct l_suppkey) as suppliers, count(distinct l_partkey) as parts, count(*) as n from lineitem group by 1 having count(*) > 10",
    "q_agg_stats": "select l_linestatus, round(stddev_pop(l_extendedprice), 4) as sd, round(var_pop(l_quantity), 6) as var, round(corr(l_quantity, l_extendedprice), 6) as r, round(regr_slope(l_extendedprice, l_quantity), 4) as slope, quantile_disc(l_quantity, 0.5) as mid, arg_max(l_orderkey, (l_extendedprice, l_orderkey)) as dearest, bool_and(l_discount <= 0.1) as small, count(*) filter (l_tax > 0.04) as taxed from lineitem group by 1",
    "q_win_rank": "select p_partkey, rank() over w as r, dense_rank() over w as dr, round(percent_rank() over w, 6) as pr, round(cume_dist() over w, 6) as cd from part window w as (partition by p_brand order by p_size)",
    "q_win_ntile": "select s_suppkey, ntile(3) over (partition by s_nationkey order by s_suppkey) as third from supplier",
    "q_win_lag": f"select stream_id, tick, v - lag(v, 1, 0) over w as step, lead(v) over w as next_v, nth_value(v, 2) over (partition by stream_id order by tick rows between unbounded preceding and unbounded following) as second_v from ({_EV}) window w as (partition by stream_id order by tick)",
    "q_win_frames": f"select stream_id, tick, cast(sum(v) over (partition by stream_id order by tick rows 4 preceding) as bigint) as last5, cast(sum(v) over (partition by stream_id order by sec range between 86400 preceding and current row) as bigint) as last_day, max(v) over (partition by stream_id order by tick) as top from ({_EV})",
    "q_set_union": "select cast(s_nationkey as bigint) as k from supplier union select cast(c_nationkey as bigint) from customer",
    "q_set_intersect": "select l_partkey from lineitem where l_returnflag = 'R' intersect select l_partkey from lineitem where l_returnflag = 'A'",
    "q_set_except": "select l_suppkey, l_returnflag from lineitem where l_quantity > 40 except all select l_suppkey, l_returnflag from lineitem where l_quantity > 45",
    "q_topk": "select o_orderkey, cast(round(o_totalprice * 100) as bigint) as v from orders order by o_totalprice desc, o_orderkey limit 25",
    "q_topk_group": "select o_orderpriority, r, o_orderkey from (select *, row_number() over (partition by o_orderpriority order by o_totalprice desc, o_orderkey) as r from orders) where r <= 3",
    "q_json_props": "select event_type, cast(sum(cast(json_extract_string(props, '$.k') as bigint)) as bigint) as s, count(*) as n from events group by 1",
    "q_strings": "select p_partkey, upper(p_brand) as b, length(p_name) as len, lower(p_type) || '-' || lpad(cast(p_size as varchar), 4, '0') as tag, regexp_replace(p_brand, '[0-9]+', '#') as shape, p_type like '%E%' as has_e from part",
    "q_dates": "select o_orderkey, year(o_orderdate) as y, datediff('day', date '1992-01-01', o_orderdate::date) as days, strftime(o_orderdate, '%Y-%m') as ym, (dayofweek(o_orderdate) + 6) % 7 as wd from orders",
    "q_arrays": "select vec_id, list_max(w) as hi, list_min(w) as lo, cast(list_sum(w) as bigint) as s, len(list_filter(w, lambda x: x > 0)) as pos, list_sort(w)[32] as mid, len(list_filter(w, lambda x: x > 300000)) > 0 as peak from (select vec_id, list_transform(embedding, lambda x: cast(round(x::double * 1000000) as bigint)) as w from embeddings)",
    "q_stream_tumbling": f"select user_id as stream_id, cast(epoch(time_bucket(interval 1 day, ts)) as bigint) as from_s, count(*) as n, cast(sum({_V}) as bigint) as s from events group by 1, 2",
    "q_stream_sliding": f"select event_type, from_s, count(*) as n, cast(sum(v) as bigint) as s from (select event_type, {_V} as v, cast(floor(epoch(ts) / 21600) * 21600 as bigint) - k * 21600 as from_s from events, range(4) t(k)) group by 1, 2",
    "q_stream_session": "select stream_id, cast(floor(min(s)) as bigint) as from_s, cast(floor(max(s) + 7200) as bigint) as to_s, count(*) as n from (select *, sum(fresh) over (partition by stream_id order by s, event_id) as burst from (select user_id as stream_id, event_id, epoch(ts) as s, case when epoch(ts) - lag(epoch(ts)) over (partition by user_id order by ts, event_id) < 7200 then 0 else 1 end as fresh from events)) group by stream_id, burst",
    "q_stream_dedup": f"select user_id as stream_id, event_id as seq, {_V} as v from events",
    "q_stream_changes": f"select stream_id, 'I' as op, cast(sum(v) as bigint) as area, arg_max(v, tick) as last_v from (select *, max(tick) over (partition by stream_id) as last_tick from ({_EV})) where tick > last_tick - 20 group by stream_id having count(*) = 20",
}
QUERIES = {n: f for n, f in globals().items() if n.startswith("q_")}
