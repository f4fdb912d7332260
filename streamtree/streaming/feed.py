"""Live streams: points from files as they arrive, the last ``ws`` values of each stream, and the changes that a tree's upkeep takes.

Sources carry times without a zone, which watermarks refuse; they are read as timestamps.
"""

from __future__ import annotations

import pickle
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming import DataStreamWriter
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..config import TreeConfig
from ..operators.model import Tree, load, save
from ..operators.policy import Decision, maintain
from ..plans.store import Scratch

EVENTS = T.StructType([T.StructField("event_id", T.LongType()), T.StructField("ts", T.TimestampNTZType()), T.StructField("user_id", T.LongType()), T.StructField("event_type", T.StringType()), T.StructField("value", T.DoubleType()), T.StructField("props", T.StringType())])
#: Groups of streams whose last values are one row of state.
BUCKETS = 256
CHANGES = "stream_id long, op string, w_old array<long>, w_new array<long>"


def events(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """The events' files as a stream, in zoned time. ``path``: a folder, or a pattern of files."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger)
    return raw.parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def event_points(stream: DataFrame, lateness: str = "1 day") -> DataFrame:
    """(stream_id, ts, seq, v) with a watermark, each event once."""
    rows = stream.withWatermark("ts", lateness).dropDuplicatesWithinWatermark(["event_id"])
    return rows.select(F.col("user_id").alias("stream_id"), "ts", F.col("event_id").alias("seq"), F.round(F.col("value") * 100).cast("long").alias("v"))


def tumbling(stream: DataFrame, width: str = "1 day", lateness: str = "2 days") -> DataFrame:
    """(stream_id, from_s, n, s): one sum for each stream and bucket."""
    by = stream.withWatermark("ts", lateness).groupBy(F.window("ts", width).alias("w"), F.col("user_id").alias("stream_id"))
    return by.agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("s")).select("stream_id", F.unix_seconds("w.start").alias("from_s"), "n", "s")


def sliding(stream: DataFrame, width: str = "1 day", step: str = "6 hours", lateness: str = "2 days") -> DataFrame:
    by = stream.withWatermark("ts", lateness).groupBy(F.window("ts", width, step).alias("w"), "event_type")
    return by.agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("s")).select("event_type", F.unix_seconds("w.start").alias("from_s"), "n", "s")


def sessions(stream: DataFrame, gap: str = "2 hours", lateness: str = "2 days") -> DataFrame:
    """(stream_id, from_s, to_s, n): bursts of a stream's events."""
    by = stream.withWatermark("ts", lateness).groupBy(F.session_window("ts", gap).alias("w"), F.col("user_id").alias("stream_id"))
    return by.agg(F.count("*").alias("n")).select("stream_id", F.unix_seconds("w.start").alias("from_s"), F.unix_seconds("w.end").alias("to_s"), "n")


def change_feed(points: DataFrame, ws: int, silent: str | None = None) -> DataFrame:
    """(stream_id, op, w_old, w_new): the last ``ws`` values of each stream before and after every trigger that brought it points.

    The window is one by count, so it is kept as state: the last values with their (ts, seq), put in order at each trigger, so that a late point
    takes its place. A stream's first whole window is an insertion. Streams silent for ``silent`` (with the watermark) are forgotten.
    """

    def run(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        held = pickle.loads(state.get[0]) if state.exists else []
        old = [v for _, _, v in held]
        for pdf in batches:
            held += list(zip(pdf["ts"].astype("int64").tolist(), pdf["seq"].tolist(), pdf["v"].tolist(), strict=True))
        held = sorted(held)[-ws:]
        state.update((pickle.dumps(held),))
        if silent:
            state.setTimeoutTimestamp(int(max(t for t, _, _ in held) // 1_000_000) + int(pd.Timedelta(silent).total_seconds() * 1000))
        new = [v for _, _, v in held]
        if len(new) == ws and new != old:
            whole = len(old) == ws
            yield pd.DataFrame({"stream_id": [key[0]], "op": ["M" if whole else "I"], "w_old": [old if whole else None], "w_new": [new]})

    def run_bucket(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        held = pickle.loads(state.get[0]) if state.exists else {}
        rows: dict[int, list] = {}
        for pdf in batches:
            ids, seq, v = ([None if x is pd.NA else x for x in pdf[c].astype("Int64")] for c in ("stream_id", "seq", "v"))  # a null makes no doubles of other streams' numbers
            for i, *point in zip(ids, pdf["ts"].astype("int64").tolist(), seq, v, strict=True):
                rows.setdefault(i, []).append(tuple(point))
        out = []
        for i, points in rows.items():
            before = held.get(i, [])
            held[i] = after = sorted(before + points)[-ws:]
            old, new = [v for _, _, v in before], [v for _, _, v in after]
            if len(new) == ws and new != old:
                whole = len(old) == ws
                out.append((i, "M" if whole else "I", old if whole else None, new))
        state.update((pickle.dumps(held),))
        if out:
            yield pd.DataFrame(out, columns=["stream_id", "op", "w_old", "w_new"])

    if not silent:  # no stream is ever let go of, so many share a call and a state
        return points.withColumn("bucket", F.pmod(F.xxhash64("stream_id"), F.lit(BUCKETS))).groupBy("bucket").applyInPandasWithState(run_bucket, CHANGES, "held binary", "append", GroupStateTimeout.NoTimeout)
    return points.groupBy("stream_id").applyInPandasWithState(run, CHANGES, "held binary", "append", GroupStateTimeout.EventTimeTimeout)


def run_out(writer: DataStreamWriter) -> None:
    """Runs a stream over what there is now. Its batches, whose plans aren't adapted to what they find, get no more partitions than keep the cores busy."""
    spark, name = writer._spark, "spark.sql.shuffle.partitions"
    held = spark.conf.get(name)
    spark.conf.set(name, str(min(int(held), 4 * spark.sparkContext.defaultParallelism)))
    try:
        writer.trigger(availableNow=True).start().awaitTermination()
    finally:
        spark.conf.set(name, held)


def upkeep(changes: DataFrame, tree_path: str, config: TreeConfig, checkpoint: str, seen: Callable[[int, Decision], None] | None = None):
    """A writer that keeps the tree under ``tree_path`` up to date: each batch makes one new version, so a batch that is replayed after a failure finds its version there and does nothing.

    Whether a stream is modified or inserted is decided by the tree: one that it has is modified from the window that the tree knows, any other comes in.
    """

    def run(batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        tree = load(spark, tree_path)
        if tree.update_no > batch_id:
            return
        held = tree.objects.select("stream_id", F.col("w_current").alias("w_old"))
        last = batch.groupBy("stream_id").agg(F.last("w_new").alias("w_new")).join(held, "stream_id", "left")
        last = last.select("stream_id", F.when(F.col("w_old").isNull(), "I").otherwise("M").alias("op"), "w_old", "w_new")
        after, decision = maintain(Tree(tree.nodes, tree.members, tree.objects, tree.update_no), last, config)
        save(after, tree_path, batch_id + 1)
        if seen:
            seen(batch_id, decision)

    return changes.writeStream.foreachBatch(run).option("checkpointLocation", checkpoint)


def drained(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """All rows that a stream gives from what there is now, written by the executors below the shared folder: neither rows nor state come to the driver.

    State is kept by RocksDB, so it may outgrow the executors' heaps. In mode ``complete`` each trigger's table takes the place of the one before.
    """
    spark = stream.sparkSession
    scratch = Scratch(spark, name)
    spark.createDataFrame([], stream.schema).write.parquet(f"{scratch.root}/rows")  # there is a table even if no trigger has rows
    writer = stream.writeStream.queryName(name).outputMode(mode).option("checkpointLocation", f"{scratch.root}/state").trigger(availableNow=True)
    if mode == "append":
        writer = writer.format("parquet").option("path", f"{scratch.root}/rows")
    else:
        writer = writer.foreachBatch(lambda batch, batch_id: batch.write.mode("overwrite").parquet(f"{scratch.root}/rows"))
    provider = "spark.sql.streaming.stateStore.providerClass"
    held = spark.conf.get(provider)
    spark.conf.set(provider, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        query = writer.start()
        query.awaitTermination()
    finally:
        spark.conf.set(provider, held)
    return spark.read.schema(stream.schema).parquet(f"{scratch.root}/rows")
