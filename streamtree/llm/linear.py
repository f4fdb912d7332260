"""Linear models over sparse indicator features: class log-count ratios, hinge loss by dual coordinate descent, calibration."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass
class Rows:
    """Sparse rows: ``index[bounds[i]:bounds[i + 1]]`` are the features that row i has; ``dense`` has further real columns."""

    index: np.ndarray
    bounds: np.ndarray
    dense: np.ndarray

    def __len__(self) -> int:
        return len(self.bounds) - 1

    def take(self, at: np.ndarray) -> Rows:
        parts = [self.index[self.bounds[i] : self.bounds[i + 1]] for i in at]
        return Rows(np.concatenate(parts) if parts else self.index[:0], np.r_[0, np.cumsum([len(p) for p in parts])].astype(np.int64), self.dense[at])

    def sums(self, weight: np.ndarray) -> np.ndarray:
        """Sum of the weights of each row's features."""
        total = np.r_[0.0, np.cumsum(weight[self.index])]
        return total[self.bounds[1:]] - total[self.bounds[:-1]]


def ratios(rows: Rows, y: np.ndarray, size: int, smooth: float = 1.0, least: int = 2, surprise: float = 1.0) -> np.ndarray:
    """Log-count ratios of the classes by feature; 0 for features of fewer than ``least`` rows or whose ratio lies within ``surprise`` standard errors of 0."""
    row = np.repeat(np.arange(len(rows)), np.diff(rows.bounds))
    p = np.bincount(rows.index[y[row] == 1], minlength=size).astype(float)
    q = np.bincount(rows.index[y[row] == 0], minlength=size).astype(float)
    n1, n0 = max(1, int(y.sum())), max(1, int((1 - y).sum()))
    r = np.log((p + smooth) / (n1 + 2 * smooth)) - np.log((q + smooth) / (n0 + 2 * smooth))
    error = np.sqrt(1 / (p + smooth) + 1 / (q + smooth))
    return np.where((p + q >= least) & (np.abs(r) >= surprise * error), r, 0.0)


def hinge(rows: Rows, scale: np.ndarray, y: np.ndarray, cost: float = 1.0, rounds: int = 12, seed: int = 7) -> tuple[np.ndarray, np.ndarray, float]:
    """Weights of features (of the scaled indicators), of dense columns and the bias: L2-regularised hinge loss, one dual variable at a time."""
    sign = np.where(y == 1, 1.0, -1.0)
    w, v, bias = np.zeros(len(scale)), np.zeros(rows.dense.shape[1]), 0.0
    parts = []
    for i in range(len(rows)):
        at = rows.index[rows.bounds[i] : rows.bounds[i + 1]]
        at = at[scale[at] != 0]
        parts.append((at, scale[at]))
    norms = np.array([float(x @ x) for _, x in parts]) + (rows.dense**2).sum(1) + 1.0
    dual = np.zeros(len(rows))
    order, rng = np.arange(len(rows)), np.random.RandomState(seed)
    for _ in range(rounds):
        rng.shuffle(order)
        moved = 0.0
        for i in order:
            at, x = parts[i]
            slope = sign[i] * (w[at] @ x + v @ rows.dense[i] + bias) - 1.0
            new = min(max(dual[i] - slope / norms[i], 0.0), cost)
            step = (new - dual[i]) * sign[i]
            if step:
                moved = max(moved, abs(step))
                dual[i] = new
                w[at] += step * x
                v += step * rows.dense[i]
                bias += step
        if moved < 1e-2 * cost:
            break
    return w, v, bias


def calibrate(margin: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Slope and offset of the logistic curve over held-out margins, by Newton's method on smoothed targets."""
    n1, n0 = int((y == 1).sum()), int((y == 0).sum())
    target = np.where(y == 1, (n1 + 1) / (n1 + 2), 1 / (n0 + 2))
    a, b = 1.0, float(np.log((n1 + 1) / (n0 + 1)))
    loss = lambda a, b: float(np.sum(np.logaddexp(0, a * margin + b) - target * (a * margin + b)))
    now = loss(a, b)
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a * margin + b, -40, 40)))
        g, h = p - target, p * (1 - p)
        m = np.array([[float((h * margin * margin).sum()) + 1e-9, float((h * margin).sum())], [float((h * margin).sum()), float(h.sum()) + 1e-9]])
        d, step = np.linalg.solve(m, [float((g * margin).sum()), float(g.sum())]), 1.0
        while step > 1e-6 and (then := loss(a - step * d[0], b - step * d[1])) > now:
            step /= 2
        if step <= 1e-6 or now - then < 1e-9:
            break
        a, b, now = a - step * d[0], b - step * d[1], then
    return a, b


@dataclass
class Model:
    """Probability of class 1 from sparse features and dense columns."""

    weight: np.ndarray
    dense: np.ndarray
    bias: float
    slope: float
    offset: float

    def margins(self, rows: Rows) -> np.ndarray:
        return rows.sums(self.weight) + rows.dense @ self.dense + self.bias

    def probabilities(self, margin: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.slope * margin + self.offset, -40, 40)))


def fit(rows: Rows, y: np.ndarray, size: int, folds: int = 4, cost: float = 1.0) -> tuple[Model, np.ndarray]:
    """The model and, for each training row, the probability from the fold that didn't see it. Rows of one class alone give a constant."""
    if len(y) < 2 * folds or min(y.sum(), len(y) - y.sum()) < folds:
        share = (y.sum() + 1) / (len(y) + 2)
        model = Model(np.zeros(size), np.zeros(rows.dense.shape[1]), 0.0, 0.0, float(np.log(share / (1 - share))))
        return model, np.full(len(y), share)
    place = np.zeros(len(y), np.int64)
    for c in (0, 1):  # each fold gets its share of both classes
        at = np.flatnonzero(y == c)
        place[at] = np.arange(len(at)) % folds
    margin = np.zeros(len(y))
    for k in range(folds):
        own, out = np.flatnonzero(place != k), np.flatnonzero(place == k)
        part = rows.take(own)
        scale = ratios(part, y[own], size)
        w, v, bias = hinge(part, scale, y[own], cost)
        margin[out] = Model(w * scale, v, bias, 1, 0).margins(rows.take(out))
    slope, offset = calibrate(margin, y)
    scale = ratios(rows, y, size)
    w, v, bias = hinge(rows, scale, y, cost)
    model = Model(w * scale, v, bias, slope, offset)
    return model, model.probabilities(margin)
