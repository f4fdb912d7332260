"""SQL surface: distances, chances, routes, spreads and neighbours by name."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Row, SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from ..config import TreeConfig
from ..operators import build
from ..operators.model import Tree, register_views
from . import distance, migration


@udtf(returnType="node_id long, depth int")
class TreeRoute:
    """Rows (node_id, depth) from the root down to a node."""

    def eval(self, node_id: int) -> Iterator[tuple[int, int]]:
        if node_id is not None and node_id > 0:
            for depth in range(node_id.bit_length()):
                yield node_id >> (node_id.bit_length() - 1 - depth), depth


def spread_function():
    """Grouped aggregate: how far values spread about a cut; the twin of ``stddev_pop(abs(cut - psi))``."""

    def run(psi: pd.Series, cut: pd.Series) -> float:
        return float(np.std(np.abs(cut.to_numpy(float) - psi.to_numpy(float)))) if len(psi) else 0.0

    return pandas_udf(run, "double")


def neighbour_function(tree: Tree, config: TreeConfig = TreeConfig(), mode: str = "pruned"):
    """A table function ``knn(q, k)`` over a tree of at most ``local_cap`` objects, whose size is checked before it goes to the executors."""
    shared = tree.objects.sparkSession.sparkContext.broadcast(build.as_local(tree, config))

    class Neighbours:
        def eval(self, row: Row, k: int):
            found, _ = shared.value.search(np.asarray(row), k, mode=mode)
            for rank, (d, i) in enumerate(found, 1):
                yield rank, int(i), int(d)

    return udtf(Neighbours, returnType="rank int, stream_id long, d long")


def register(spark: SparkSession, tree: Tree | None = None, config: TreeConfig = TreeConfig()) -> None:
    """``erp``, ``l1``, ``l2``, ``area_gap``, ``displacement``, ``p_cross``, ``spread``, ``tree_route``; with a tree also ``knn`` and the views of its tables."""
    distance.register_sql(spark)
    migration.register_sql(spark)
    spark.udf.register("spread", spread_function())
    spark.udtf.register("tree_route", TreeRoute)
    if tree is not None:
        spark.udtf.register("knn", neighbour_function(tree, config))
        register_views(tree)
