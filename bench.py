"""Headline timings: one JSON line. BENCH_SF_DIR and BENCH_CPUS set the tables and the threads."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    import numpy as np

    from streamtree.config import TreeConfig
    from streamtree.functions.distance import erp_batch
    from streamtree.operators import build, knn, policy, update
    from streamtree.plans.store import Scratch
    from streamtree.sources import series as S
    from streamtree.workloads import experiments, relational, streams

    config, times, facts = TreeConfig(), {}, {}
    scratch = Scratch(spark, "bench")

    def timed(name, run):
        began = time.perf_counter()
        out = run()
        times[name] = round(time.perf_counter() - began, 3)
        return out

    def drain(df):
        df.write.format("noop").mode("overwrite").save()

    a = np.random.RandomState(0).randint(0, 1000, (20_000, 20))
    began = time.perf_counter()
    erp_batch(a, a[::-1])
    facts["erp_cells_per_second_core"] = round(20_000 * 400 / (time.perf_counter() - began))
    timed("q_points_lineitem", lambda: drain(streams.q_points_lineitem(spark, SF_DIR)))
    timed("q_windows_ws20", lambda: drain(streams.q_windows_ws20(spark, SF_DIR)))
    timed("q_changes", lambda: drain(streams.q_changes(spark, SF_DIR)))
    timed("q_join_inner", lambda: drain(relational.q_join_inner(spark, SF_DIR)))
    timed("q_win_frames", lambda: drain(relational.q_win_frames(spark, SF_DIR)))
    timed("q_erp_consecutive", lambda: drain(streams.q_erp_consecutive(spark, SF_DIR)))
    w = scratch.cut(S.windows(S.integrate(S.supplier_prices(spark, SF_DIR)), 20, updates=1))
    objects = w.where("update_no = 0").select("stream_id", "w")
    tree = timed("build_suppliers", lambda: build.construct(objects, config))
    timed("observe_update", lambda: update.observe_changes(tree, S.changes(w), config)[0].cut(scratch))
    timed("maintain_update", lambda: policy.maintain(tree, S.changes(w), config))
    queries = objects.where("stream_id % 5 = 0").select(F.col("stream_id").alias("query_id"), F.col("w").alias("q"), F.lit(10).alias("k"))
    timed("knn_tree_batch", lambda: drain(knn.tree_knn(queries, tree, config)))
    timed("knn_exact_batch", lambda: drain(knn.exact(queries, objects, config)))
    timed("build_parts", lambda: experiments.w15_scale(spark, SF_DIR).collect())
    timed("replay_grid", lambda: drain(experiments.grid(spark, SF_DIR, (50,), (20, 35), updates=40, measure=20)))
    try:
        from streamtree.llm import queries as llm
    except ImportError:
        llm = None
    if llm is not None:
        for name, run in llm.queries().items():
            timed(name, lambda run=run: drain(run(spark, SF_DIR)))
    print(json.dumps({"metric": "total_seconds", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": SF_DIR.rsplit("sf", 1)[-1], "facts": facts}))


if __name__ == "__main__":
    main()
