import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from streamtree.functions import distance as D

GOLDEN = [([1, 2], [2], 1), ([1, 3], [4], 2), ([1, 2, 3], [2, 2, 2], 2), ([], [3, 4], 7), ([0, 5], [5, 0], 0), ([7, 8], [7, 8], 0)]


def plain(a, b, gap=0):
    """The recurrence cell by cell."""
    t = np.zeros((len(a) + 1, len(b) + 1), int)
    for i in range(len(a) + 1):
        for j in range(len(b) + 1):
            ways = []
            if i:
                ways.append(t[i - 1, j] + abs(a[i - 1] - gap))
            if j:
                ways.append(t[i, j - 1] + abs(b[j - 1] - gap))
            if i and j:
                ways.append(t[i - 1, j - 1] + abs(a[i - 1] - b[j - 1]))
            t[i, j] = min(ways, default=0)
    return int(t[-1, -1])


@pytest.mark.parametrize("a, b, d", GOLDEN)
def test_golden(a, b, d):
    assert D.pairs_distance("erp", [np.array(a, int)], [np.array(b, int)])[0] == d
    assert D.pairs_distance("erp", [np.array(b, int)], [np.array(a, int)])[0] == d


series = st.lists(st.integers(-50, 50), min_size=0, max_size=9)


@settings(max_examples=200, deadline=None)
@given(series, series, st.integers(-5, 5))
def test_kernel_is_the_recurrence(a, b, gap):
    got = D.pairs_distance("erp", [np.array(a, int)], [np.array(b, int)], gap)[0]
    assert got == plain(a, b, gap)
    assert D.pairs_distance("erp", [np.array(a, int)], [np.array(b, int)], gap, band=20)[0] == got


@settings(max_examples=100, deadline=None)
@given(series, series, series)
def test_triangle(a, b, c):
    d = lambda x, y: D.pairs_distance("erp", [np.array(x, int)], [np.array(y, int)])[0]
    assert d(a, c) <= d(a, b) + d(b, c)


@settings(max_examples=100, deadline=None)
@given(st.lists(st.tuples(st.integers(-50, 50), st.integers(-50, 50)), min_size=1, max_size=9))
def test_bounds(pairs):
    a, b = (np.array(x) for x in zip(*pairs, strict=True))
    d = D.pairs_distance("erp", [a], [b])[0]
    assert abs(a.sum() - b.sum()) <= d <= np.abs(a - b).sum()
    assert D.pairs_distance("erp", [a], [b], 0, band=1)[0] >= d


def test_columns_and_sql_form_agree(spark):
    rows = spark.createDataFrame([(a, b) for a, b, _ in GOLDEN] + [([3, 1, 4, 1], [5, 9, 2]), (None, [1])], "a array<long>, b array<long>")
    out = rows.select(D.erp("a", "b").alias("d"), F.expr(D.erp_sql("a", "b")).alias("s")).collect()
    assert [r["d"] for r in out][: len(GOLDEN)] == [d for *_, d in GOLDEN]
    assert all(r["d"] == r["s"] for r in out[:-1])
    assert out[-1]["d"] is None


def test_uneven_windows_are_refused():
    with pytest.raises(ValueError):
        D.pairs_distance("l1", [np.array([1, 2])], [np.array([1])])
    with pytest.raises(KeyError):
        D.metric("none")


def test_sql_names(spark):
    D.register_sql(spark)
    assert spark.sql("select erp(array(1L, 3L), array(4L)) as d, area_gap(array(1L, 3L), array(4L)) as g").first()[:] == (2, 0)


def test_sql_pairs_are_compiled_and_equal_the_recurrence(spark):
    from streamtree.operators import knn

    r = np.random.default_rng(3)
    for n in (1, 2, 20, 30):  # 30 is longer than what is projected
        w = r.integers(-40, 40, (7, n)).tolist()
        w += [w[0], w[2], w[0]]  # copies
        rows = spark.createDataFrame(list(enumerate(w)), "stream_id long, w array<long>")
        got = knn.all_pairs_sql(rows.where("stream_id < 5"), rows, 3)
        assert {(x["a_id"], x["b_id"]): x["d"] for x in got.collect()} == {(a, b): plain(w[a], w[b], 3) for a in range(5) for b in range(10) if a != b}
        assert ("CASE WHEN (size(" in got._jdf.queryExecution().optimizedPlan().toString()) == (n == 30)


def test_sql_pairs_beyond_exact_doubles(spark):
    from streamtree.operators import knn

    rows = spark.createDataFrame([(0, [2**60 + 1, 3]), (1, [2**60, 5])], "stream_id long, w array<long>")
    assert {(x["a_id"], x["b_id"]): x["d"] for x in knn.all_pairs_sql(rows, rows).collect()} == {(0, 1): 3, (1, 0): 3}
