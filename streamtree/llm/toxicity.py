"""Toxicity: a chain of classifiers, one for each category, each seeing what those before it found.

The categories are predicted in a fixed order by linear models over word indicators (words and word beginnings, scaled
by class log-count ratios; hinge loss by dual coordinate descent). The probabilities of the earlier categories are
further columns of the later models. In training these columns hold out-of-fold probabilities, so that a later model
learns how far an earlier one can be trusted on texts it hasn't seen.

Categories are columns of ``labels``, each 0 or 1, in the order given. Where the last of them is a mark of any toxicity, and
narrower ones aren't labelled, ``kinds`` of them are found from the marked rows: the features that tell toxic rows
from others, as their log-count ratios say, are clustered by the rows that they come together in, and a toxic row has
the kinds near which it lies (one or more). No word lists are used, so languages are treated alike. Kinds come before the
last category in the chain.

At most ``most`` labelled rows, those of the smallest hashes of their id, are used to fit: the documented bound.
Null labels aren't used; null or empty texts have no words. Without labels of both classes probabilities are constant.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .features import WIDTH, rows_of, word_features
from .linear import Model, Rows, fit, ratios
from .quality import sample_rows


@dataclass
class Chain:
    """Categories in their order, the model of each, and how well its out-of-fold probabilities rank the training rows (area under the curve)."""

    names: list[str]
    models: list[Model]
    ranked: list[float]


def _ranked(p: np.ndarray, y: np.ndarray) -> float:
    """Chance that a row of class 1 has a higher probability than one of class 0, ties half; 0.5 without rows of both."""
    n1 = int(y.sum())
    if not 0 < n1 < len(y):
        return 0.5
    _, place, size = np.unique(p, return_inverse=True, return_counts=True)
    rank = (np.cumsum(size) - (size - 1) / 2)[place]
    return float((rank[y == 1].sum() - n1 * (n1 + 1) / 2) / (n1 * (len(y) - n1)))


def kinds_of(rows: Rows, y: np.ndarray, kinds: int, rounds: int = 10, near: float = 0.5) -> np.ndarray:
    """For each row and kind 0 or 1: clusters of the rows of class 1, by cosine of the features that tell them from the others.

    A row has every kind whose cosine is at least ``near`` of that of its best; rows of class 0 have none.
    """
    out = np.zeros((len(rows), kinds), np.int64)
    if not kinds:
        return out
    telling = np.maximum(ratios(rows, y, WIDTH, surprise=3.0), 0.0)
    own = rows.take(np.flatnonzero(y == 1))
    length = np.sqrt(own.sums(telling**2))
    some = np.flatnonzero(length > 1e-6)
    if not len(some):
        return out
    own, length = own.take(some), length[some]
    row = np.repeat(np.arange(len(own)), np.diff(own.bounds))
    value = telling[own.index] / length[row]

    def likeness(centre: np.ndarray) -> np.ndarray:
        return own.sums(centre * telling) / length

    def centre_of(members: np.ndarray) -> np.ndarray:
        total = np.bincount(own.index, weights=value * members[row], minlength=WIDTH)
        return total / max(float(np.sqrt(total @ total)), 1e-9)

    # each first centre is the row least like those before it
    like = np.zeros((len(own), kinds))
    at = int(np.argmax(likeness(centre_of(np.ones(len(own))))))
    for k in range(kinds):
        like[:, k] = likeness(centre_of(np.arange(len(own)) == at))
        at = int(np.argmin(like[:, : k + 1].max(1)))
    for _ in range(rounds):
        best = like.argmax(1)
        after = np.stack([likeness(centre_of(best == k)) for k in range(kinds)], 1)
        if np.allclose(after, like):
            break
        like = after
    out[np.flatnonzero(y == 1)[some]] = (like >= np.maximum(near * like.max(1, keepdims=True), 1e-6)).astype(np.int64)
    return out


def train(docs: DataFrame, labels: DataFrame, categories: Sequence[str] = ("toxic",), kinds: int = 3, most: int = 8000) -> Chain:
    """The chain: all categories but the last, ``kinds`` of the last, and the last."""
    rows, y = sample_rows(docs, labels, list(categories), most, word_features)
    marks = (y > 0).astype(np.int64)
    marks = np.c_[marks[:, :-1], kinds_of(rows, marks[:, -1], kinds), marks[:, -1:]]
    chain = Chain([*categories[:-1], *(f"{categories[-1]}_{k + 1}" for k in range(kinds)), categories[-1]], [], [])
    for own in marks.T:
        model, unseen = fit(rows, own, WIDTH)
        chain.models.append(model)
        chain.ranked.append(_ranked(unseen, own))
        rows = Rows(rows.index, rows.bounds, np.c_[rows.dense, unseen])
    return chain


def with_toxicity(docs: DataFrame, chain: Chain, threshold: float = 0.5) -> DataFrame:
    """``docs`` with ``p_<category>`` for each link of the chain, ``score`` (of the last) and ``is_toxic``; such columns are replaced."""
    shared = docs.sparkSession.sparkContext.broadcast(chain.models)
    names = [f"p_{c}" for c in chain.names]
    out = docs.drop(*names, "score", "is_toxic").withColumns({n: F.lit(0.0) for n in names})
    text_at = out.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = np.zeros((batch.num_rows, len(names)))
            for lo, hi, rows in rows_of(batch.column(text_at).cast(pa.string()), word_features):
                for k, model in enumerate(shared.value):
                    found[lo:hi, k] = model.probabilities(model.margins(Rows(rows.index, rows.bounds, found[lo:hi, :k])))
            yield pa.RecordBatch.from_arrays([*batch.columns[: -len(names)], *(pa.array(np.ascontiguousarray(found[:, k])) for k in range(len(names)))], schema=batch.schema)

    return out.mapInArrow(run, out.schema).withColumns({"score": F.col(names[-1]), "is_toxic": F.col(names[-1]) >= threshold})


def toxicity(docs: DataFrame, labels: DataFrame, categories: Sequence[str] = ("toxic",), kinds: int = 3, most: int = 8000, threshold: float = 0.5) -> DataFrame:
    return with_toxicity(docs, train(docs, labels, categories, kinds, most), threshold)
