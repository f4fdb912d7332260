from dataclasses import replace

import numpy as np
import pytest
from pyspark.sql import functions as F

from streamtree.config import TreeConfig
from streamtree.functions import distance as D
from streamtree.functions.distance import pairs_distance
from streamtree.operators import knn, replay, tiles
from streamtree.operators.kernels import LocalTree
from streamtree.workloads import experiments, streams

SF = "/root/testdata/sf0.001"
R = np.random.default_rng(5)


def meets_in_pairs(df) -> bool:
    return "NestedLoopJoin" in df._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("name, wa, wb", [("erp", 7, 4), ("erp", 1, 1), ("erp", 5, 0), ("l1", 6, 6), ("l2", 6, 6), ("area", 3, 5)])
@pytest.mark.parametrize("size", [500, 10**12])
def test_tables_of_distances(name, wa, wb, size):
    q, o = R.integers(-size, size, (5, wa)), R.integers(-size, size, (9, wb))
    want = [pairs_distance(name, [x] * 9, list(o)) for x in q]
    assert np.array_equal(tiles.table(name, q, o), want)


def test_nearest_of_ties_over_batches_and_nulls(spark):
    """Many copies, several k, a query that is no object, and windows of two lengths."""
    w = [[i % 3] * (2 + i % 2) for i in range(200)]
    objects = spark.createDataFrame([*enumerate(w), (200, None)], "stream_id long, w array<long>")
    queries = spark.createDataFrame([(0, w[0], 5), (7, w[7], 300), (-1, [2, 2], 1), (-2, None, 4)], "query_id long, q array<long>, k int")
    got = {}
    for r in knn.exact(queries, objects).collect():
        got.setdefault(r.query_id, []).append((r["rank"], r.stream_id, r.d))
    for i, q, k in ((0, w[0], 5), (7, w[7], 300), (-1, [2, 2], 1)):
        every = sorted((int(pairs_distance("erp", [q], [x])[0]), j) for j, x in enumerate(w) if j != i)[:k]
        assert sorted(got[i]) == [(n, j, d) for n, (d, j) in enumerate(every, 1)]
    assert set(got) == {0, 7, -1}


def test_label_purity_compares_by_tables(spark):
    assert not meets_in_pairs(experiments.w16_label_purity(spark, SF))


def test_sub_windows_compare_by_tables(spark):
    assert not meets_in_pairs(streams.q_sub_window_knn(spark, SF))
    objects = spark.createDataFrame([(1, [5, 0, 0, 5, 0, 0]), (2, [9, 9, 9, 9, 9, 1])], "stream_id long, w array<long>")
    queries = spark.createDataFrame([(1, [0, 0])], "query_id long, q array<long>")
    assert [tuple(r) for r in knn.best_sub_windows(queries, objects, 5, TreeConfig(metric="l1")).orderBy("rank").collect()] == [(1, 1, 1, 0, 1), (1, 2, 2, 10, 4)]


def test_pairs_of_unequal_lengths_compare_by_tables(spark):
    assert not meets_in_pairs(streams.q_erp_unequal(spark, SF))


def test_unequal_pairs_are_of_all_objects(spark, monkeypatch):
    """every customer is beside every other one, not those of ids divisible by 20 alone; parts of few bytes give the same pairs."""
    import duckdb

    con = duckdb.connect()
    con.execute(f"create view orders as select * from '{SF}/orders.parquet'")
    want = sorted(con.execute(streams.SQL["q_erp_unequal"]).fetchall())
    got = sorted(tuple(r) for r in streams.q_erp_unequal(spark, SF).collect())
    n = con.execute("select count(distinct o_custkey) from orders").fetchone()[0]
    assert len(got) == n * (n - 1) and got == want
    monkeypatch.setattr(tiles, "PART", 500)
    rng = np.random.default_rng(5)
    w = {i: rng.integers(-99, 99, i % 4).tolist() for i in range(60)}
    objects = spark.createDataFrame([*w.items(), (60, None), (None, [1])], "stream_id long, w array<long>")
    got = {(r.a_id, r.b_id): r.d for r in knn.every_pair(objects).collect()}
    assert got == {(i, j): pairs_distance("erp", [x], [y])[0] for i, x in w.items() for j, y in w.items() if i != j}


def test_a_shared_replay_has_the_trace_of_one_task(spark, monkeypatch):
    from streamtree.operators import replay

    walks = R.integers(-900, 900, (21, 40)).cumsum(1)
    points = spark.createDataFrame([(i, t, int(v)) for i, row in enumerate(walks) for t, v in enumerate(row)], "stream_id long, tick long, v long")
    configs, got = {p: TreeConfig(policy=p, conf_floor=0.8) for p in ("migrate", "threshold")}, []
    for share in (400, 10):
        monkeypatch.setattr(replay, "SHARE", share)
        trace = replay.replay_grid(points, configs, 6, 3)
        got.append([[round(x, 9) if isinstance(x, float) and x == x else str(x) for x in r] for r in trace.orderBy("config", "update_no").collect()])
    assert got[0] == got[1] and len(got[0]) == 14
    assert "part" in trace._jdf.queryExecution().executedPlan().toString()


def test_no_alignment_where_bounds_meet(monkeypatch):
    """of windows one of which lies above the other all the way, the difference of areas is the distance, and no alignment is made; others are aligned."""
    rng = np.random.default_rng(5)
    low, high = rng.integers(-900, 0, (40, 6)), rng.integers(0, 900, (50, 6))
    want = D._aligned(np.repeat(low, 50, 0), np.tile(high, (40, 1)), 3)
    mixed = rng.integers(-900, 900, (90, 6)) + rng.integers(-900, 900, (90, 1))
    every = D._aligned(np.repeat(mixed, 90, 0), np.tile(mixed, (90, 1)), 3)
    assert (tiles.table("erp", mixed, mixed, 3).ravel() == every).all()
    assert (D.erp_batch(np.repeat(mixed, 90, 0), np.tile(mixed, (90, 1)), 3) == every).all()
    for module, name in ((tiles, "erp_cells"), (D, "erp_cells"), (D, "_aligned")):
        monkeypatch.setattr(module, name, None)
    assert (D.erp_batch(np.repeat(low, 50, 0), np.tile(high, (40, 1)), 3) == want).all()
    monkeypatch.setattr(tiles, "MANY", 0)
    assert (tiles.table("erp", low, high, 3).ravel() == want).all()


def test_small_nodes_share_calls(monkeypatch):
    """a build makes one call for the small nodes of a level, and accuracy makes one for all pivots."""
    rng = np.random.default_rng(6)
    w = rng.integers(-999, 999, (900, 1)) + rng.integers(-99, 99, (900, 8))
    calls = []
    real = D.metric("erp")
    monkeypatch.setitem(D._registry, "erp", replace(real, batch=lambda *a: calls.append(1) or real.batch(*a)))
    tree = LocalTree(np.arange(900), w, TreeConfig(ws=8, pairs=2))
    assert len(tree.nodes) > 200 and len(calls) < 30
    calls.clear()
    acc, _ = replay.accuracy(tree, 9)
    assert acc == 1.0 and len(calls) < 5


def test_accuracy_holds_few_distances_at_once(monkeypatch):
    """F1, F4: of all queries' distances from pivots and objects a block is held, and nodes don't keep the tables that they were scored by."""
    w = np.random.default_rng(7).integers(-999, 999, (700, 6)).cumsum(1)
    tree = LocalTree(np.arange(700), w, TreeConfig(ws=6, pairs=2))
    assert all(node.d1.base is None or node.d1.base.size == node.n for node in tree.nodes.values())
    tree.current = w[::-1].copy()
    want, made, table = replay.found(tree, 9, 1, 2), [], tiles.table
    monkeypatch.setattr(replay, "HELD", 20_000)
    monkeypatch.setattr(tiles, "table", lambda *a: made.append(len(a[1]) * len(a[2])) or table(*a))
    assert replay.found(tree, 9, 1, 2) == pytest.approx(want) and want[0] < 350
    assert max(made) <= 20_000 < sum(made)


def test_accuracy_by_streams_goes_up_to_all(spark, monkeypatch):
    """the largest configuration has all suppliers, however many there are, beside those of fewer."""
    asked, row = [], experiments.S.table(spark, SF, "supplier")
    many = row.limit(1).crossJoin(spark.range(1234)).drop("id")
    monkeypatch.setattr(experiments.S, "table", lambda *a: many)
    monkeypatch.setattr(experiments, "grid", lambda spark, sf_dir, sizes, *a, **kw: asked.append(sizes) or spark.createDataFrame([("frozen/10/20", 0.5)], "config string, accuracy double"))
    experiments.w5_accuracy_by_streams(spark, SF).collect()
    assert asked == [(10, 25, 50, 75, 100, 300, 1000, 1234)]
    points = spark.createDataFrame([(i, t, (i * t) % 17) for i in range(12) for t in range(24)], "stream_id long, tick long, v long")
    configs = {str(n): TreeConfig() for n in (3, 7, 12, 20)}
    trace = replay.replay_grid(points, configs, 2, 5, {c: int(c) for c in configs})
    assert {(r.config, r.n) for r in trace.collect()} == {("3", 3), ("7", 7), ("12", 12), ("20", 12)}
