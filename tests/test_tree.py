import numpy as np
import pytest
from pyspark.sql import functions as F

from streamtree.config import TreeConfig
from streamtree.functions.distance import erp_batch, metric
from streamtree.operators import build, confidence, kernels, knn, metrics, model, policy, update
from streamtree.operators.kernels import LocalTree
from streamtree.operators.replay import replay
from streamtree.workloads import experiments, trees

WALKS = np.cumsum(np.random.RandomState(4).randint(-100, 101, (60, 120)), axis=1)


def local(n=50, **kw):
    return LocalTree(np.arange(n), WALKS[:n, :20].copy(), TreeConfig(**kw))


@pytest.mark.parametrize("n, leaves", [(0, 1), (1, 1), (2, 1), (3, 1), (7, 1), (8, 2), (50, 8)])
def test_shape(n, leaves):
    t = local(n)
    assert sum(x.leaf for x in t.nodes.values()) == leaves
    assert len(t.nodes) == 2 * leaves - 1
    lo, hi = confidence.node_count_bounds(max(n, 2), 8)
    assert np.floor(lo) <= len(t.nodes) <= hi
    assert t.confidence == 1


def test_equal_windows_and_constant_streams():
    t = LocalTree(np.arange(30), np.zeros((30, 20), int), TreeConfig())
    assert len(t.nodes) == 1 and t.search(np.zeros(20, int), 3)[0] == [(0, 0), (0, 1), (0, 2)]


def test_fresh_tree_is_exact_and_audits_as_right():
    for kw in ({}, {"pivots": "random"}, {"rule": "ball"}, {"cut": "zero"}, {"sample": 10}, {"objective": "mean"}, {"metric": "l1"}):
        t = local(**kw)
        assert all(v == (1, 1) for v in t.audit().values())
        for q in range(0, 50, 7):
            d = t.kernel.batch(WALKS[:50, :20], WALKS[q : q + 1, :20])
            want = sorted((x.item(), i) for i, x in enumerate(d) if i != q)[:5]
            assert [x for x, _ in t.search(WALKS[q, :20], 5, exclude=q)[0]] == [x for x, _ in want]


def test_observed_changes():
    t = local()
    before = {n: x.correctness for n, x in t.nodes.items()}
    assert t.observe(np.arange(50), t.current.copy()) == []  # nothing moved
    t.observe(np.arange(3), WALKS[:3, 1:21])
    assert all(x.correctness <= before[n] for n, x in t.nodes.items())
    route = {n for r in range(3) for n, x in t.nodes.items() if r in x.rows}
    assert all(t.nodes[n].correctness == 1 for n in t.nodes if n not in route)
    for n, x in t.nodes.items():
        assert x.confidence <= x.correctness + 1e-12
        if not x.leaf:
            assert x.confidence <= max(t.nodes[2 * n].confidence, t.nodes[2 * n + 1].confidence) + 1e-12


def test_rebuilding_a_part():
    t = local()
    t.observe(np.arange(50), WALKS[:50, 1:21])
    above = t.nodes[1].correctness
    t.rebuild(2)
    assert t.nodes[2].confidence == 1 and t.nodes[1].correctness == above
    assert all(t.nodes[n].correctness == 1 for n in t.subtree(2))
    assert sorted(np.r_[t.nodes[2].rows, t.nodes[3].rows].tolist()) == list(range(50))


def test_insert_ratio_and_split():
    t = local(8)
    for x in t.nodes.values():
        x.correctness = 0.75
    t.insert(np.array([55]), WALKS[55:56, :20])
    assert t.nodes[1].correctness == pytest.approx(7 / 9)
    for i in range(40, 50):
        t.insert(np.array([i]), WALKS[i : i + 1, :20])
    assert len(t.nodes) > 3 and all(x.n < 8 for x in t.nodes.values() if x.leaf)
    d = erp_batch(WALKS[t.ids, :20], WALKS[45:46, :20])
    assert [x for x, _ in t.search(WALKS[45, :20], 4)[0]] == sorted(d.tolist())[:4]


def test_policies():
    trace = {p: replay(np.arange(50), WALKS[:50], TreeConfig(policy=p, conf_floor=0.7, max_fraction=0.25, pairs=2), 60, 10) for p in ("frozen", "migrate", "threshold", "eager")}
    cost = {p: t[["build", "select", "shift", "delta", "insert"]].iloc[-1].sum() for p, t in trace.items()}
    acc = {p: t["accuracy"].mean() for p, t in trace.items()}
    assert cost["frozen"] < cost["migrate"] and cost["frozen"] < cost["threshold"] < cost["eager"]
    assert acc["eager"] == 1 and acc["threshold"] >= acc["migrate"] - 0.02 and acc["threshold"] > acc["frozen"] - 1e-9
    assert (trace["threshold"]["confidence"] >= 0.7).all()
    assert trace["migrate"]["full_rebuilds"].max() == 0 and trace["frozen"]["delta"].max() == 0


def test_object_by_object_is_the_batch_while_nothing_is_rebuilt():
    one, all_ = (LocalTree(np.arange(50), WALKS[:50, :20].copy(), TreeConfig(policy="threshold", conf_floor=0, benefit_floor=1e9, granularity=g)) for g in ("object", "batch"))
    for t in (one, all_):
        kernels.maintain(t, np.arange(50), WALKS[:50, 1:21])
    assert all(one.nodes[n].confidence == pytest.approx(x.confidence) for n, x in all_.nodes.items())


def test_safe_search_of_a_stale_tree():
    t = local()
    t.current = WALKS[:50, 60:80].copy()
    for q in range(0, 50, 5):
        want = sorted(int(x) for i, x in enumerate(erp_batch(t.current, t.current[q : q + 1])) if i != q)[:5]
        assert [x for x, _ in t.search(t.current[q], 5, exclude=q, mode="safe")[0]] == want
    assert len(t.search(t.current[0], 5, mode="budget", budget=30)[0]) == 5
    assert len(t.search(t.current[0], 5, mode="descend")[0]) == 5


@pytest.fixture(scope="module")
def objects(spark):
    return spark.createDataFrame([(i, WALKS[i, :20].tolist()) for i in range(50)], "stream_id long, w array<long>")


def changes(spark, a, b):
    return spark.createDataFrame([(i, "M", WALKS[i, a : a + 20].tolist(), WALKS[i, b : b + 20].tolist()) for i in range(50)], "stream_id long, op string, w_old array<long>, w_new array<long>")


def rows(tree):
    return [(r.node_id, r.n, round(r.correctness, 9), round(r.confidence, 9)) for r in tree.nodes.orderBy("node_id").collect()]


def test_rounds_build_the_same_tree_as_memory(spark, objects):
    t, far = local(), build.construct(objects.repartition(3), TreeConfig(local_cap=12))
    assert rows(far) == [(n, x.n, 1.0, 1.0) for n, x in sorted(t.nodes.items())]
    nodes, members = build.tables_of(t)
    assert set(map(tuple, far.members.collect())) == set(members[["node_id", "stream_id", "side", "d1", "d2"]].itertuples(index=False, name=None))
    assert {(r.node_id, r.cut, tuple(r.near1)) for r in far.nodes.collect()} == {(r.node_id, r.cut, tuple(r.near1)) for r in nodes.itertuples()}
    assert confidence.counts_within_bounds(far.nodes, 50, 8)


CHOICES = [{"rule": "ball", "safe": True}, {"pairs": None, "objective": "mean", "form": "plain"}, {"pairs": 2, "sample": 10, "objective": "min", "reference": "indexed", "metric": "l1", "near": 2}]


@pytest.mark.parametrize("choice", CHOICES, ids=str)
def test_rounds_follow_memory_for_every_choice(spark, objects, choice, monkeypatch):
    """A cap of 24 objects a task against one of all: the build, an observed update, a partial rebuild with shifted pivots, and answers."""
    monkeypatch.setattr(build, "EXACT", 30)  # medians of the upper nodes by passes, of the lower ones at once
    config = TreeConfig(**choice, local_cap=24)
    t, far = local(**choice), build.construct(objects.repartition(3), config)
    same = lambda: rows(far) == [(n, x.n, round(x.correctness, 9), round(x.confidence, 9)) for n, x in sorted(t.nodes.items())]
    assert same()
    far, _ = update.observe_changes(far, changes(spark, 0, 1).select("stream_id", "w_old", "w_new"), config)
    t.update_no = 1
    t.observe(np.arange(50), WALKS[:50, 1:21])
    assert same()
    if 2 in t.nodes and t.nodes[2].n > 24:
        far = update.rebuild(far, 2, config)
        t.rebuild(2)
        assert same()
        want = {(n, int(t.ids[r])) for n, x in t.nodes.items() for r in x.rows}
        assert {(r.node_id, r.stream_id) for r in far.members.select("node_id", "stream_id").collect()} == want
        assert {r.node_id: r.p1_id for r in far.nodes.where("p1_id is not null").collect()} == {n: x.p1_id for n, x in t.nodes.items() if x.p1 is not None}
    got = {r.node_id: round(r.correctness, 9) for r in confidence.audit_as(far, config).collect()}
    assert got == {n: round(e, 9) for n, (e, _) in t.audit().items() if t.nodes[n].p1 is not None}
    now = far.objects.select("stream_id", F.col("w_current").alias("w"))
    q = now.where("stream_id % 9 = 0").select(F.col("stream_id").alias("query_id"), F.col("w").alias("q"), F.lit(5).alias("k"))
    assert set(map(tuple, knn.tree_knn(q, far, config, "safe").collect())) == set(map(tuple, knn.exact(q, now, config).collect()))
    late = update.insert(far, spark.createDataFrame([(70 + i, WALKS[50 + i, 1:21].tolist()) for i in range(3)], "stream_id long, w array<long>"), config, split=False)
    t.insert(np.arange(70, 73), WALKS[50:53, 1:21], split=False)
    assert {r.node_id: r.n for r in late.nodes.collect()} == {n: x.n for n, x in t.nodes.items()}


@pytest.mark.parametrize("bins", [2, 3, 4096])
def test_exact_medians_by_passes(spark, bins):
    rng = np.random.RandomState(9)
    sizes, data = {1: 1, 2: 2, 3: 777, 4: 40, 5: 6}, []
    for g, n in sizes.items():
        data += [(g, int(x)) for x in (rng.randint(-10**6, 10**6, n) if g != 4 else rng.randint(0, 2, n))]
    got = {r["g"]: r["cut"] for r in build.medians(spark.createDataFrame(data, "g long, psi long"), ["g"], bins=bins).collect()}
    assert got == {g: sorted(x for k, x in data if k == g)[(n - 1) // 2] for g, n in sizes.items()}


def test_bad_objects_are_refused(spark, objects):
    add = lambda i, w: objects.unionByName(spark.createDataFrame([(i, w)], "stream_id long, w array<long>"))
    for bad, why in ((add(99, None), "no window"), (add(99, [1, None]), "nulls"), (add(None, [0] * 20), "no id"), (add(99, [1, 2]), "equal lengths"), (add(7, [0] * 20), "2 times")):
        with pytest.raises(ValueError, match=why):
            build.construct(bad, TreeConfig())
    assert build.construct(objects.limit(0), TreeConfig()).nodes.count() == 0
    with pytest.raises(ValueError, match="granularity"):
        policy.maintain(build.construct(objects, TreeConfig()), changes(spark, 0, 1), TreeConfig(granularity="object"))


def test_few_wide_nodes_are_broadcast():
    assert model.broadcast_levels(100) == model.TOP and model.broadcast_levels(1 << 20) == 6 and model.broadcast_levels(1 << 40) == 1


def test_distributed_upkeep_follows_memory(spark, objects):
    config = TreeConfig(conf_floor=0.8)
    t, far = local(conf_floor=0.8), build.construct(objects, config)
    for u in (1, 2):
        far, decision = policy.maintain(far, changes(spark, u - 1, u), config)
        kernels.maintain(t, np.arange(50), WALKS[:50, u : u + 20])
        assert rows(far) == [(n, x.n, round(x.correctness, 9), round(x.confidence, 9)) for n, x in sorted(t.nodes.items())]
        assert decision.act in ("partial", "full", "defer")
    assert confidence.above_correctness(far.nodes).count() == 0 == confidence.above_sides(far.nodes).count()
    for method in ("levels", "paths"):
        again = {r.node_id: r.confidence for r in confidence.roll_up(far.nodes, method).collect()}
        assert again[1] == pytest.approx(t.confidence)


@pytest.mark.parametrize("config", [TreeConfig(local_cap=12), TreeConfig(rule="ball"), TreeConfig(metric="l1")])
@pytest.mark.parametrize("levels", [12, 2])
def test_search_above_and_below_the_broadcast(spark, objects, monkeypatch, config, levels):
    monkeypatch.setattr(model, "TOP", levels)
    tree = build.construct(objects, config)
    q = objects.where("stream_id % 9 = 0").select(F.col("stream_id").alias("query_id"), F.col("w").alias("q"), F.lit(5).alias("k"))
    none = q.limit(1).select(F.lit(-1).cast("long").alias("query_id"), F.lit(None).cast("array<long>").alias("q"), "k")
    truth = set(map(tuple, knn.exact(q.unionByName(none), objects, config).collect()))
    for mode in ("pruned", "safe"):
        assert set(map(tuple, knn.tree_knn(q.unionByName(none), tree, config, mode).collect())) == truth
    opened = knn.reached(q, tree, config).collect()
    nodes, m = {n.node_id: n for n in tree.nodes.collect()}, metric(config.metric)
    for r in {r.query_id: r for r in opened}.values():
        todo, seen = [1], []
        while todo:
            n = nodes[todo.pop()]
            seen.append(n)
            if not n.is_leaf:
                a, b = (m.batch(np.array([r.q]), np.array([p]))[0] if p is not None else 0 for p in (n.p1, n.p2))
                wide = (1 if n.p2 is None else 2) * r.r
                todo += [2 * n.node_id] * int(a - b <= n.cut + wide) + [2 * n.node_id + 1] * int(a - b > n.cut - wide)
        assert sorted(n.node_id for n in seen if n.is_leaf) == sorted(x.node_id for x in opened if x.query_id == r.query_id)
        got = metrics.pruning(knn.reached(q, tree, config).where(F.col("query_id") == r.query_id), tree).first()
        leaves = [n for n in seen if n.is_leaf]
        assert (got.nodes, got.leaves, got.members, round(got.share, 9)) == (len(seen), len(leaves), sum(n.n for n in leaves), round(sum(n.n for n in leaves) / len(objects.collect()), 9))
        break


def test_fractional_distances_are_refused_over_tables(spark, objects):
    with pytest.raises(ValueError, match="whole"):
        build.construct(objects, TreeConfig(metric="l2"))


def test_answers_and_guarantee(spark, objects):
    config = TreeConfig()
    tree = build.construct(objects, config)
    q = objects.where("stream_id % 9 = 0").select(F.col("stream_id").alias("query_id"), F.col("w").alias("q"), F.lit(5).alias("k"))
    truth = knn.exact(q, objects)
    assert set(map(tuple, knn.tree_knn(q, tree).collect())) == set(map(tuple, truth.collect()))
    assert metrics.mean_accuracy(knn.tree_knn(q, tree, mode="descend"), truth) <= 1
    stale, _ = policy.maintain(tree, changes(spark, 0, 60), config.with_(policy="frozen"))
    now = stale.objects.select("stream_id", F.col("w_current").alias("w"))
    q2 = now.where("stream_id % 9 = 0").select(F.col("stream_id").alias("query_id"), F.col("w").alias("q"), F.lit(5).alias("k"))
    assert set(map(tuple, knn.tree_knn(q2, stale, mode="safe").collect())) == set(map(tuple, knn.exact(q2, now).collect()))
    many = q.withColumn("k", F.lit(200))  # more than there are
    assert knn.tree_knn(many, tree).count() == 49 * q.count()
    sure = knn.with_guarantee(truth, q, tree).select("confidence", "route_confidence").distinct().collect()
    assert [tuple(r) for r in sure] == [(1.0, 1.0)]


def test_delete_insert_save_load(spark, objects, tmp_path):
    config = TreeConfig()
    tree = build.construct(objects.where("stream_id < 40"), config)
    more = update.insert(tree, objects.where("stream_id >= 40"), config)
    assert more.nodes.where("node_id = 1").first()["n"] == 50
    assert more.nodes.where("is_leaf and n >= 8").count() == 0
    assert confidence.audit(more).where("correctness < 1").count() == 0
    less = update.delete(more, objects.where("stream_id < 10").select("stream_id"), config)
    assert less.nodes.where("node_id = 1").first()["n"] == 40 and less.objects.count() == 40
    model.save(tree, str(tmp_path), 0)
    model.save(less, str(tmp_path), 1)
    assert model.load(spark, str(tmp_path)).objects.count() == 40 and model.load(spark, str(tmp_path), 0).objects.count() == 40
    assert rows(model.load(spark, str(tmp_path), 1)) == rows(less)


def test_paths(spark):
    df = spark.range(1, 16).withColumnRenamed("id", "node_id")
    got = {r.node_id: sorted(r.a) for r in df.select("node_id", model.ancestors("node_id").alias("a")).collect()}
    assert got[13] == [1, 3, 6, 13] and got[1] == [1]
    assert {r.node_id for r in df.where(model.under("node_id", 3)).collect()} == {3, 6, 7, 12, 13, 14, 15}


def test_roll_up_by_hand(spark):
    nodes = spark.createDataFrame([(1, 0, 8, 0.9, 1.0, False), (2, 1, 4, 0.75, 1.0, True), (3, 1, 4, 1.0, 1.0, True)], "node_id long, level int, n long, correctness double, confidence double, is_leaf boolean")
    for method in ("paths", "levels"):
        assert {r.node_id: round(r.confidence, 9) for r in confidence.roll_up(nodes, method).collect()} == {1: 0.7875, 2: 0.75, 3: 1.0}
    rolled = confidence.roll_up(nodes)
    gains = {r.node_id: round(r.gain, 9) for r in policy.benefits(rolled, TreeConfig(exclude_root=False)).collect()}
    assert gains == {1: 1.7, 2: 1.0}


def test_text_copies_are_all_pairs_at_distance_zero(spark, tmp_path):
    rng = np.random.default_rng(4)
    word = lambda: "x" * int(rng.integers(1, 4))
    prose = lambda n: " ".join(word() for _ in range(n))
    long = prose(80)
    texts = {1: long, 2: long + " x", 305: long, 306: long.replace("x", "y"), 400: prose(5), 500: long, 501: "", 502: None}
    texts |= {600 + i: prose(2) for i in range(30)}
    spark.createDataFrame(list(texts.items()), "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    series = {i: [len(x) for x in t.split()] for i, t in texts.items() if t}

    def erp(a, b):
        row = np.cumsum([0, *b]).tolist()
        for x in a:
            old, row = row, [row[0] + x]
            for j, y in enumerate(b):
                row.append(min(old[j] + abs(x - y), old[j + 1] + x, row[j] + y))
        return row[-1]

    pairs = {(i, j) for i in series for j in series if i < j and erp(series[i], series[j]) == 0}
    got = {(r["query_id"], r["stream_id"]) for r in trees.q_text_copies(spark, str(tmp_path)).collect()}
    members: dict = {}
    for first, other in got:
        members.setdefault(first, {first}).add(other)
    assert {(i, j) for m in members.values() for i in m for j in m if i < j} == pairs and len(got) == len({j for _, j in got})
    assert {(1, 305), (1, 306), (1, 500)} <= got


def test_sample_answers_come_from_all_streams(spark, monkeypatch):
    rng = np.random.RandomState(8)
    series = {i: rng.randint(-50, 51, 60).cumsum() for i in range(30)}
    series[12] = series[29][::-1].copy()
    series[12][10:30] = series[29][-20:]
    rows = [(i, t, int(v)) for i, vs in series.items() for t, v in enumerate(vs)]
    monkeypatch.setattr(experiments, "walks", lambda s, d: s.createDataFrame(rows, "stream_id long, tick long, v long"))
    got = [(r["d"], r["stream"], r["end_tick"]) for r in experiments.w9_sample_answers(spark, "").orderBy("rank").collect()]
    q = series[29][-20:][None]
    every = [(int(erp_batch(q, vs[e - 20 : e][None])[0]), i, e - 1) for i, vs in series.items() for e in range(20, 61, 5) if (i, e) != (29, 60)]
    assert got == sorted(every)[:5] and got[0] == (0, 12, 29)


def test_long_run_follows_4000_updates(spark, monkeypatch):
    class Asked(Exception):
        pass

    def grid(points, configs, updates, measure):
        raise Asked(updates)

    monkeypatch.setattr(experiments, "replay_grid", grid)
    with pytest.raises(Asked, match="^4000$"):
        experiments.QUERIES["w6_long_run"](spark, "/root/testdata/sf0.001")


def test_all_pairs_have_no_bound(spark):
    frontier = spark.range(9).select(F.lit(1).cast("long").alias("node_id"), F.col("id").alias("stream_id"), F.array("id").alias("w"))
    plan = lambda pairs: build.candidate_pairs(frontier, TreeConfig(pairs=pairs))._jdf.queryExecution().analyzed().toString()
    assert " < 6" in plan(3) and " < " not in plan(None)
    assert build.candidate_pairs(frontier, TreeConfig(pairs=None)).count() == 4


def test_a_torn_version_is_never_read(spark, objects, tmp_path):
    """A failure between the writes leaves the version there was; the retry publishes a whole one."""
    tree, path = build.construct(objects, TreeConfig()), str(tmp_path)
    model.save(tree, path, 0)
    bad = tree.objects.withColumn("leaf_id", F.when(F.raise_error(F.lit("lost")).isNull(), F.col("leaf_id")))
    with pytest.raises(Exception, match="lost"):
        model.save(model.Tree(tree.nodes, tree.members, bad), path, 1)
    assert model.versions(spark, path).keys() == {0} and model.load(spark, path).update_no == 0
    model.save(tree, path, 1)
    assert model.load(spark, path).update_no == 1 and rows(model.load(spark, path)) == rows(tree)
    assert model.history(spark, path).groupBy("version").count().count() == 2


def trace_rows(spark):
    """Two configurations: update, confidence, accuracy, whether it bounds, build, select, delta, rebuilds."""
    made = [("a", 0, 1.0, 1.0, 1, 100, 50, 0, 0), ("a", 1, 0.9, 0.95, 1, 100, 50, 10, 0), ("a", 2, 0.6, 0.7, 1, 120, 60, 20, 1), ("a", 4, 0.9, 0.75, 0, 120, 60, 40, 2), ("b", 0, 1.0, 1.0, 1, 80, 0, 0, 0), ("b", 4, 1.0, float("nan"), -1, 80, 0, 0, 0)]
    df = spark.createDataFrame(made, "config string, update_no int, confidence double, accuracy double, bound_ok int, build long, select long, delta long, full_rebuilds int")
    return df.withColumns({"shift": F.lit(0), "insert": F.lit(0), "partial_rebuilds": F.lit(0)})


def test_measures_of_a_trace_by_hand(spark):
    t = trace_rows(spark)
    get = lambda df: {r[0]: tuple(r)[1:] for r in df.collect()}
    assert {(r.config, r.phase): r.distances for r in metrics.ledger(t).where("distances > 0").collect()} == {("a", "build"): 120, ("a", "select"): 60, ("a", "delta"): 40, ("b", "build"): 80}
    assert get(metrics.average_cost(t)) == {"a": (220, 55.0, 17.5, 4), "b": (80, 20.0, 0.0, 4)}
    assert get(metrics.bound_rate(t)) == {"a": (0.75,), "b": (1.0,)}
    assert get(metrics.survival(t)) == {"a": (2,), "b": (None,)}
    assert get(metrics.deferral(t)) == {"a": (2, 2.0, 2)}
    costs = spark.createDataFrame([("migrate", "x", 10.0), ("threshold", "x", 20.0), ("eager", "x", 80.0)], "policy string, setting string, per_update double")
    assert get(metrics.cost_ratios(costs)) == {"x": (0.5, 0.125, 0.25)}
    assert get(metrics.cost_table(costs)) == {"migrate": (10.0,), "threshold": (20.0,), "eager": (80.0,)}


def test_replayed_accuracy_is_that_of_the_search():
    from streamtree.operators.replay import accuracy

    for kw in ({}, {"rule": "ball"}):
        t = local(40, **kw)
        t.current = WALKS[:40, 25:45].copy()
        hits = 0
        for q in range(40):
            d = np.sort(np.delete(erp_batch(t.current, t.current[q : q + 1]), q))
            hits += sum(x <= d[3] for x, _ in t.search(t.current[q], 4, exclude=q)[0]) / 4
        assert accuracy(t, 4)[0] == pytest.approx(hits / 40)


def test_queries_over_whole_trees_against_memory(spark):
    """Benefits after an update, and the shape of a tree, from trees in memory over the same windows."""
    from streamtree.sources import series as S

    sf = "/root/testdata/sf0.001"
    w = {u: dict(sorted((r["stream_id"], r["w"]) for r in trees._later_windows(spark, sf, 1).where(f"update_no = {u}").collect())) for u in (0, 1)}
    ids = np.array(list(w[0]))
    t = LocalTree(ids, np.array(list(w[0].values())), TreeConfig())
    changed = t.observe(np.arange(len(ids)), np.array([w[1][i] for i in ids.tolist()]))
    want = {n: round((1 - t.nodes[n].confidence) * t.nodes[n].n, 6) for n in changed if t.nodes[n].confidence < 1}
    assert {r["node_id"]: r["gain"] for r in trees.q_benefits(spark, sf).collect()} == pytest.approx(want)
    users = S.windows(S.user_events(spark, sf), 20, updates=0).orderBy("stream_id").collect()
    t = LocalTree(np.array([r["stream_id"] for r in users]), np.array([r["w"] for r in users]), TreeConfig())
    got = trees.q_tree_shape(spark, sf).first()
    leaves = [x.n for x in t.nodes.values() if x.leaf]
    assert (got["nodes"], got["leaves"], got["least_leaf"], got["largest_leaf"]) == (len(t.nodes), len(leaves), min(leaves), max(leaves))
    assert got["mean_leaf"] == pytest.approx(np.mean(leaves)) and got["height"] == max(x.level for x in t.nodes.values()) + 1


def reads_orders(spark, name: str) -> bool:
    from streamtree.workloads import catalogue

    return "orders.parquet" in catalogue.queries()[name](spark, "/root/testdata/sf0.001")._jdf.queryExecution().executedPlan().toString()


def test_q_confidence_rollup_reads_orders(spark):
    assert reads_orders(spark, "q_confidence_rollup")


def test_q_confidence_rollup_levels_reads_orders(spark):
    assert reads_orders(spark, "q_confidence_rollup_levels")


def test_q_mc_1d_reads_orders(spark):
    assert reads_orders(spark, "q_mc_1d")


def test_q_ramp_reads_orders(spark):
    assert reads_orders(spark, "q_ramp")


def test_w1_partition_1d_reads_orders(spark):
    assert reads_orders(spark, "w1_partition_1d")


def test_window_trios_are_a_streams_own_windows(spark):
    points = spark.createDataFrame([(1, t, None, 10 * t) for t in range(7)] + [(2, t, None, t) for t in range(5)], "stream_id long, tick long, ts timestamp, v long")
    got = {(tuple(r.a), tuple(r.b), tuple(r.s)) for r in experiments.window_trios(points, 2).collect()}
    assert got == {((0, 10), (20, 30), (40, 50))}
    assert experiments.window_trios(points, 1).count() == 5 + 3


@pytest.mark.parametrize("mode", ["pruned", "safe", "descend"])
def test_search_shuffles_neither_queries_nor_leaves(spark, monkeypatch, mode):
    """bounded queries and nodes go to the tasks that hold the objects; answers are those of the joins."""
    rng = np.random.default_rng(8)
    w = rng.integers(-999, 999, (400, 1)) // 100 * 100 + rng.integers(-40, 40, (400, 6))
    w[300:] = w[5]  # copies
    objects = spark.createDataFrame([(i, x.tolist()) for i, x in enumerate(w)], "stream_id long, w array<long>")
    config = TreeConfig(ws=6, pairs=2)
    tree = build.construct(objects, config)
    asked = spark.createDataFrame([(i, w[i].tolist(), 1 + i % 7) for i in range(0, 400, 9)] + [(-1, [0] * 6, 500), (-2, None, 3)], "query_id long, q array<long>, k int")
    monkeypatch.setattr(knn, "WALKED", 16)
    walked = []
    monkeypatch.setattr(knn, "_walk", lambda *a, f=knn._walk: walked.append(1) or f(*a))
    got = sorted(map(tuple, knn.tree_knn(asked, tree, config, mode).collect()))
    assert not walked and got
    monkeypatch.setattr(knn, "BLOCK_BYTES", 0)
    assert got == sorted(map(tuple, knn.tree_knn(asked, tree, config, mode).collect())) and walked


def test_pivots_of_rounds_are_chosen_once_by_tables(spark, objects, monkeypatch):
    """Tables of distances score pivots as joined pairs do, and a round makes its pivots once."""
    config = TreeConfig()
    frontier = objects.withColumn("node_id", (F.col("stream_id") % 2 + 1).cast("long"))
    pairs = build.candidate_pairs(frontier, config)
    score = lambda: {(r.node_id, r.pair): (r.cut, round(r.spread, 6)) for r in build.spreads(frontier, pairs, config).collect()}
    tabled = score()
    monkeypatch.setattr(build, "TABLED", 0)
    assert tabled == score() and tabled
    members, chosen = build.split_level(frontier, config, 0)
    plan = members._jdf.queryExecution().optimizedPlan().toString()
    assert "stddev" not in plan and "row_number" not in plan


def test_a_build_leaves_its_tree_alone_on_disk(spark, objects):
    """below the scratch folder of a build there are no windows but the tree's own, in compressed files; large and small caps give the same tree."""
    from pathlib import Path

    got = []
    for cap in (12, 50_000):
        tree = build.construct(objects, TreeConfig(local_cap=cap))
        places = {str(Path(f.removeprefix("file://")).parent) for t in (tree.nodes, tree.members, tree.objects) for f in t.inputFiles()}
        top = {str(Path(p).parent) for p in places}
        assert len(top) == 1 and len(places) == 3
        wide = {str(f.parent) for f in Path(top.pop()).glob("*/*.parquet") if "w" in spark.read.parquet(str(f)).columns}
        assert not wide
        got.append(rows(tree))
    assert got[0] == got[1]
    assert all(".zstd." in f for f in tree.objects.inputFiles())
