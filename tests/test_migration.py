import numpy as np
import pytest
from pyspark.sql import functions as F

from streamtree.config import TreeConfig
from streamtree.functions import migration as M

CASES = [(8, 10, 30, 0.266667, 0.0), (60, 10, 30, 2.0, 0.0375), (600, 10, 30, 20.0, 0.5), (5, 20, 24, 2.083333, 0.0401041667), (0, 3, 3, 0.0, 0.0), (4, 0, 9, 0.0, 0.0), (4, 9, 9, float("inf"), 0.5)]


def test_displacement_and_chance(spark):
    df = spark.createDataFrame([c[:3] for c in CASES], "delta long, d1 long, d2 long")
    out = df.select(M.displacement("delta", "d1", "d2").alias("a")).withColumn("p", M.p_cross("a")).collect()
    for r, (*_, a, p) in zip(out, CASES, strict=True):
        assert r["a"] == pytest.approx(a, abs=1e-6)
        assert r["p"] == pytest.approx(p, abs=1e-9)
    local = M.p_values(*(np.array([c[k] for c in CASES]) for k in range(3)), 0, TreeConfig())
    assert np.allclose(local, [c[4] for c in CASES], atol=1e-9)


def test_ramp_ends_and_is_monotone(spark):
    p = [r[0] for r in spark.range(0, 2500).select(M.p_cross(F.col("id") / 100)).collect()]
    assert p[80] == 0 and p[1680] == 0.5 and max(p) == 0.5
    assert all(x <= y for x, y in zip(p, p[1:], strict=False))


def test_step_and_sides(spark):
    df = spark.createDataFrame([(5, 10, 20), (6, 10, 20)], "delta long, d1 long, d2 long")
    assert [r[0] for r in df.select(M.p_step("delta", "d1", "d2")).collect()] == [0.0, 0.5]
    assert [r[0] for r in spark.createDataFrame([(3, 3), (4, 3)], "psi long, cut long").select(M.side("psi", "cut")).collect()] == [1, 2]


def test_table_of_chances(spark):
    got = [r[0] for r in spark.createDataFrame([(0.0,), (1.5,), (9.0,)], "a double").select(M.p_table("a", [(1, 0.0), (2, 0.4)])).collect()]
    assert got == pytest.approx([0.0, 0.2, 0.4])


def test_residues_agree(spark):
    ids = np.arange(1000) * 7919
    df = spark.createDataFrame([(int(i),) for i in ids], "id long").select(F.expr(M.mixed(3, "cast(5 as bigint)", "id")).alias("h"))
    assert [r["h"] for r in df.collect()] == M.mixed_values(3, 5, ids).tolist()


def test_simulated_step_of_scalars(spark):
    bins = {r["bin"]: r["p_hat"] for r in M.simulate(spark, 20_000, 1, 2, "abs", "noise", 0.25, 8.0, "plain").collect()}
    assert all(p == 0 for b, p in bins.items() if b < 4)  # less than half the gap never crosses
    assert max(p for b, p in bins.items() if b >= 8) > 0.25


def test_simulated_ramp_rises(spark):
    bins = M.simulate(spark, 4_000, 20, 1)
    rows = {r["bin"]: r["p_hat"] for r in bins.where("trials >= 40").collect()}
    assert rows[0] < 0.02 and rows[max(rows)] > 0.3
    fit = M.fit_ramp(bins).first()
    assert 0 < fit["slope"] < 0.2 and fit["tau1"] < fit["tau2"]


def test_configuration_is_checked():
    for wrong in ({"policy": "none"}, {"min_split": 3}, {"conf_floor": 2}, {"tau1": 20}):
        with pytest.raises(ValueError):
            TreeConfig(**wrong)
    assert TreeConfig().neighbours(55) == 5 and TreeConfig(k=3).neighbours(9) == 3 and TreeConfig().neighbours(4) == 1
