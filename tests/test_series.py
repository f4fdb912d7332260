import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from streamtree.config import TreeConfig
from streamtree.operators import build, model
from streamtree.sources import series as S
from streamtree.streaming import feed
from streamtree.workloads import catalogue

SF = "/root/testdata/sf0.001"
LIGHT = ["q_points_lineitem", "q_normalised", "q_walk", "q_windows_ws20", "q_windows_framed", "q_changes", "q_area_bounds", "q_erp_pairs", "q_erp_unequal", "q_range", "q_step_1d", "q_join_asof", "q_join_interval", "q_agg_rollup", "q_win_frames", "q_set_except", "q_stream_tumbling", "q_stream_session", "q_stream_changes", "q_confidence_rollup", "q_two_levels"]


def points(spark, values):
    return spark.createDataFrame([(s, t, None, v) for s, vs in values.items() for t, v in enumerate(vs)], S.POINTS)


def test_windows_see_no_later_value(spark):
    p = points(spark, {1: [1, 2, 3, 4], 2: [5, 6]})
    got = {(r.update_no, r.stream_id): r.w for r in S.windows(p, 3).collect()}
    assert got == {(0, 1): [1, 2, 3], (1, 1): [2, 3, 4]}
    assert {(r.update_no, tuple(r.w)) for r in S.windows(p, 2, shift=2).where("stream_id = 1").collect()} == {(0, (1, 2)), (1, (3, 4))}


def test_changes_and_late_streams(spark):
    w = spark.createDataFrame([(0, 1, [1]), (1, 1, [2]), (1, 2, [3])], "update_no int, stream_id long, w array<long>")
    got = {(r.update_no, r.stream_id, r.op) for r in S.changes(w).collect()}
    assert got == {(1, 1, "M"), (1, 2, "I")}


def test_constant_and_empty_streams(spark):
    p = points(spark, {1: [4, 4, 4], 2: [1, 3]})
    got = {(r.stream_id, r.tick): r.v for r in S.normalise(p).collect()}
    assert got[1, 0] == 0 and got[2, 0] == 0 and got[2, 1] == 1_000_000
    assert S.windows(points(spark, {}), 3).count() == 0
    assert S.integrate(points(spark, {})).count() == 0


def test_wrong_windows_fail_early(spark):
    w = spark.createDataFrame([(1, [1, None])], "stream_id long, w array<long>")
    with pytest.raises(Exception, match="2 values long"):
        S.of_length(w, 2).collect()
    with pytest.raises(TypeError):
        S.checked(spark.range(3))


def test_files(spark, tmp_path):
    p = points(spark, {1: [1, 2], 2: [3]}).select("stream_id", "tick", "v")
    p.write.csv(str(tmp_path / "csv"), header=True)
    p.write.json(str(tmp_path / "json"))
    (tmp_path / "one.txt").write_text("5\n6\n7\n")
    for form in ("csv", "json"):
        assert {(r.stream_id, r.tick, r.v) for r in S.read_series(spark, str(tmp_path / form), form).collect()} == {(1, 0, 1), (1, 1, 2), (2, 0, 3)}
    assert [r.v for r in S.read_series(spark, str(tmp_path / "one.txt"), "text").orderBy("tick").collect()] == [5, 6, 7]


@pytest.mark.parametrize("name", LIGHT)
def test_against_sql(spark, name):
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    own = catalogue.queries()[name](spark, SF)
    names = sorted(own.columns)
    show = lambda r: tuple("" if x is None or x != x else f"{x:.9g}" if isinstance(x, float) else str(x) for x in r)
    got = sorted(map(show, own.select(names).collect()))
    want = con.execute(f"select {', '.join(chr(34) + n + chr(34) for n in names)} from ({catalogue.oracle_sql()[name]})").fetchall()
    assert got == sorted(map(show, want))


def test_entry(spark):
    out = entry.entry(spark)
    assert {"query_id", "rank", "stream_id", "d", "confidence", "route_confidence"} <= set(out.columns)
    assert out.count() == 10
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_live_upkeep(spark, tmp_path):
    """A tree follows a stream of files, and a batch that is run again changes nothing."""
    e = spark.read.parquet(f"{SF}/events.parquet")
    w = S.windows(S.user_events(spark, SF).where("tick < 20"), 20, updates=0).select("stream_id", "w")
    config = TreeConfig(policy="threshold")
    model.save(build.construct(w, config), str(tmp_path / "tree"), 0)
    for k in range(3):
        e.where(F.col("event_id") % 3 == k).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    rows = feed.change_feed(feed.event_points(feed.events(spark, str(tmp_path / "in")), "30 days"), 20, silent="30 days")
    seen = []
    for _ in range(2):
        q = feed.upkeep(rows.where("op = 'M'"), str(tmp_path / "tree"), config, str(tmp_path / "cp"), lambda b, d: seen.append(b)).trigger(availableNow=True).start()
        q.awaitTermination()
    assert seen == sorted(set(seen)) and len(seen) >= 2
    last = model.load(spark, str(tmp_path / "tree"))
    want = {r.stream_id: r.w for r in spark.createDataFrame([(r.stream_id, r.vs[-20:]) for r in S.whole_series(S.user_events(spark, SF)).collect()], "stream_id long, w array<long>").collect()}
    got = {r.stream_id: r.w_current for r in last.objects.collect()}
    assert sum(got[s] == want[s] for s in got) >= 0.9 * len(got)


def test_drained_points_stay_with_the_executors(spark):
    from streamtree.workloads import relational

    out = relational.q_stream_dedup(spark, SF)
    assert out.inputFiles() and out.count() == spark.read.parquet(f"{SF}/events.parquet").count()
    none = feed.event_points(feed.events(spark, f"{SF}/events.parque[x]"))
    assert feed.drained(none, "none").count() == 0


def test_drained_sessions_stay_with_the_executors(spark):
    from streamtree.workloads import relational

    provider = spark.conf.get("spark.sql.streaming.stateStore.providerClass")
    out = relational.q_stream_session(spark, SF)
    assert out.inputFiles() and out.agg(F.sum("n")).first()[0] == spark.read.parquet(f"{SF}/events.parquet").count()
    assert spark.conf.get("spark.sql.streaming.stateStore.providerClass") == provider


def test_hundredths_are_rounded_as_decimals(spark):
    values = [0.005, 0.015, 0.025, -0.005, 1.005, 2.675, 123456.785, -99.995, 0.0049999999999999, 901.0, None]
    rows = spark.createDataFrame([(v,) for v in values], "x double")
    assert [r for r in rows.select(S.hundredths("x")).collect()] == [r for r in rows.select(F.round(F.col("x") * 100).cast("long")).collect()]


def test_first_windows_of_walks_order_only_early_rows(spark, monkeypatch):
    """The self-join's windows come from few rows a stream, and are those of whole walks."""
    from streamtree.workloads import streams

    whole = S.windows(S.integrate(S.supplier_prices(spark, SF)), 20, updates=0).select("stream_id", "w")
    ordered, as_is = [], S.to_points
    monkeypatch.setattr(S, "to_points", lambda df, *more: (ordered.append(df), as_is(df, *more))[1])
    got = streams._start_windows(spark, SF)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, whole.collect()))
    assert sum(df.count() for df in ordered) < S.table(spark, SF, "lineitem").count() / 2


def test_starts_of_short_streams_and_missing_times(spark):
    rows = spark.sql("select * from values (1L, timestamp_ntz'2020-05-01 00:00:00', 1L, 1D), (1L, null, 2L, 2D), (1L, timestamp_ntz'1960-01-01 00:00:00', 3L, 4D), (2L, timestamp_ntz'2020-01-01 00:00:00', 4L, null), (3L, timestamp_ntz'2020-01-01 00:00:00', 5L, 8D), (null, null, 6L, 8D) as t(k, at, i, v)")
    first, mean = S.starts(rows, "k", ("at", "i"), F.col("v"), "at", 2)
    assert {(r.stream_id, r.tick, r.v) for r in first.collect()} == {(1, 0, 2), (1, 1, 4), (3, 0, 8)}
    assert {tuple(r) for r in mean.collect()} == {(1, 2), (3, 8)}


def test_streams_that_share_a_state_change_as_alone(spark, tmp_path):
    e = spark.read.parquet(f"{SF}/events.parquet").where("user_id < 300")
    for k in range(2):
        e.where(F.col("event_id") % 2 == k).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    points = feed.event_points(feed.events(spark, str(tmp_path / "in")), "40 days")
    found = []
    for name, silent in (("shared", None), ("alone", "90 days")):
        rows, held = [], spark.conf.get("spark.sql.shuffle.partitions")
        spark.conf.set("spark.sql.shuffle.partitions", "64")
        writer = feed.change_feed(points, 5, silent).writeStream.option("checkpointLocation", str(tmp_path / name))
        feed.run_out(writer.foreachBatch(lambda batch, n, rows=rows: rows.append((batch.sparkSession.conf.get("spark.sql.shuffle.partitions"), sorted(map(str, batch.collect()))))))
        assert spark.conf.get("spark.sql.shuffle.partitions") == "64"
        spark.conf.set("spark.sql.shuffle.partitions", held)
        assert {n for n, _ in rows} == {"16"}  # four for each core
        found.append([x for _, x in rows if x])
    assert found[0] == found[1] and len(found[0]) == 2
