"""Quality classifier: support vectors over naive Bayes features.

N-gram indicators of a text are scaled by the classes' log-count ratios, and a linear hinge-loss model is fitted to
them by dual coordinate descent (``linear.fit``). Scores are probabilities from a logistic curve over held-out margins.

The model is fitted on the driver from at most ``most`` labelled rows, those of the smallest hashes of their id: the
documented bound. Rows whose label is null aren't used; of several labels of one id the smallest counts. Null and empty texts have
no features and get the score of the bias alone. Without labels of both classes every score is the class share.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .blocks import Block
from .features import WIDTH, rows_of, shape_features
from .linear import Model, Rows, fit


def fold_of(doc_id: str | Column = "doc_id", folds: int = 5) -> Column:
    """crc32 of an id's text modulo ``folds``."""
    return F.pmod(F.crc32(F.coalesce((F.col(doc_id) if isinstance(doc_id, str) else doc_id).cast("string"), F.lit("")).cast("binary")), F.lit(folds))


#: Features of a training row; texts of less than some 50 kB have fewer.
FEATURES = 16_384


def _bounded(rows: Rows) -> Rows:
    """``rows`` with at most FEATURES features each."""
    size = np.diff(rows.bounds)
    if not len(size) or size.max() <= FEATURES:
        return rows
    keep = np.ones(len(rows.index), bool)
    for i in np.flatnonzero(size > FEATURES):
        a, b = rows.bounds[i], rows.bounds[i + 1]
        mixed = rows.index[a:b].astype(np.uint64) * np.uint64(2654435761) & np.uint64(0xFFFFFFFF)
        keep[a:b] = False
        keep[a + np.argsort(mixed, kind="stable")[:FEATURES]] = True
    return Rows(rows.index[keep], np.r_[0, np.cumsum(np.minimum(size, FEATURES))].astype(rows.bounds.dtype), rows.dense)


def sample_rows(docs: DataFrame, labels: DataFrame, columns: list[str], most: int, kind: Callable[[Block], list[tuple[np.ndarray, np.ndarray]]]) -> tuple[Rows, np.ndarray]:
    """Features and labels of at most ``most`` labelled rows in the order of their ids' text, and a column of labels for each of ``columns``.

    What comes to the driver is bounded: one row of an id (that of the smallest text hash), and of a row at most ``FEATURES`` features, those of the smallest mixed numbers.
    """
    kept = labels.where(F.col("doc_id").isNotNull() & F.expr(" and ".join(f"{c} is not null" for c in columns)))
    kept = kept.groupBy("doc_id").agg(*[F.min(F.col(c).cast("int")).alias(c) for c in columns]).orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)
    rows = docs.select(F.col("doc_id"), F.col("text").cast("string").alias("text")).join(F.broadcast(kept), "doc_id").select("doc_id", "text", F.array(*columns).alias("y"))
    rows = rows.groupBy("doc_id").agg(F.min_by("text", F.xxhash64("text")).alias("text"), F.first("y").alias("y"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, hi, found in rows_of(batch.column(1), kind):
                found = _bounded(found)
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(lo, hi - lo), batch.column(2).slice(lo, hi - lo), pa.LargeListArray.from_arrays(found.bounds, found.index.astype(np.int32)).cast(pa.list_(pa.int32()))],
                    ["doc_id", "y", "x"],
                )

    id_type = docs.schema["doc_id"].dataType.simpleString()
    got = rows.mapInArrow(run, f"doc_id {id_type}, y array<int>, x array<int>").toArrow()
    order = np.argsort(np.array([str(i) for i in got["doc_id"].to_pylist()], dtype=object), kind="stable")
    lists = got["x"].combine_chunks() if len(got) else pa.array([], pa.list_(pa.int32()))
    bounds = np.r_[0, np.cumsum(np.asarray(lists.value_lengths()))].astype(np.int64) if len(got) else np.zeros(1, np.int64)
    flat = np.asarray(lists.flatten()).astype(np.int64)
    y = np.array(got["y"].to_pylist(), np.int64).reshape(len(got), len(columns))
    return Rows(flat, bounds, np.zeros((len(got), 0))).take(order), y[order]


def train(docs: DataFrame, labels: DataFrame, label: str = "quality", most: int = 8000) -> Model:
    rows, y = sample_rows(docs, labels, [label], most, shape_features)
    return fit(rows, (y[:, 0] > 0).astype(np.int64), WIDTH)[0]


def with_scores(docs: DataFrame, model: Model, column: str = "score") -> DataFrame:
    """``docs`` with the probability of class 1; a column of that name is replaced."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    out = docs.drop(column).withColumn(column, F.lit(0.0))
    text_at = out.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            score = np.zeros(batch.num_rows)
            for lo, hi, rows in rows_of(batch.column(text_at).cast(pa.string()), shape_features):
                score[lo:hi] = shared.value.probabilities(shared.value.margins(rows))
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(score)], schema=batch.schema)

    return out.mapInArrow(run, out.schema)


def quality(docs: DataFrame, labels: DataFrame, most: int = 8000, threshold: float = 0.3) -> DataFrame:
    """``docs`` with ``held_out``, ``score`` and ``predicted``: learnt from labelled rows that aren't held out."""
    model = train(docs, labels.where(fold_of() != 0), "quality", most)
    scored = with_scores(docs.drop("held_out", "predicted"), model)
    return scored.withColumns({"held_out": fold_of() == 0, "predicted": F.when(F.col("score") >= threshold, 1).otherwise(0)})
