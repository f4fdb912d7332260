import numpy as np
import pytest

from streamtree.config import TreeConfig
from streamtree.functions import sqlapi
from streamtree.operators import build

W = np.cumsum(np.random.RandomState(2).randint(-9, 10, (30, 12)), axis=1)


def test_names_in_sql(spark):
    objects = spark.createDataFrame([(i, w.tolist()) for i, w in enumerate(W)], "stream_id long, w array<long>")
    tree = build.construct(objects, TreeConfig(ws=12))
    sqlapi.register(spark, tree, TreeConfig(ws=12))
    assert [tuple(r) for r in spark.sql("select * from tree_route(13)").collect()] == [(1, 0), (3, 1), (6, 2), (13, 3)]
    assert spark.sql("select displacement(60, 10, 30) as a, p_cross(displacement(60, 10, 30)) as p").first()[:] == (2.0, pytest.approx(0.0375))
    assert spark.sql("select spread(psi, cut) as s from values (1L, 2L), (5L, 2L) t(psi, cut)").first()["s"] == 1.0
    near = spark.sql(f"select * from knn(array({', '.join(map(str, W[4]))}), 3) order by rank").collect()
    assert near[0]["stream_id"] == 4 and near[0]["d"] == 0 and len(near) == 3
    assert spark.table("tree_nodes").count() == tree.nodes.count()
