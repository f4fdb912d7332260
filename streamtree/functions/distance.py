"""Distances between windows: vectorised kernels, Arrow functions over them, SQL forms, and a registry."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

#: Cells that one batch of the kernel may hold at once.
ROOM = 1 << 20


#: Pairs from which on a batch is worth filling one cell at a time, and how many are filled together.
MANY, TOGETHER = 1024, 1 << 14


def narrow(a: np.ndarray, b: np.ndarray, gap: float) -> tuple[np.ndarray, np.ndarray]:
    """Both in 32 bits, if no sum of an alignment can leave them."""
    if a.dtype.kind == "i" and b.dtype.kind == "i" and isinstance(gap, int):
        most = max((max(abs(int(x.min())), abs(int(x.max()))) for x in (a, b) if x.size), default=0)
        if (most + abs(gap)) * (a.shape[1] + b.shape[1] + 2) < 2**31:
            return a.astype(np.int32), b.astype(np.int32)
    return a, b


def erp_cells(xs: list[np.ndarray], ys: list[np.ndarray], shape: tuple[int, ...], gap: float, kind: np.dtype) -> np.ndarray:
    """One cell of the alignment table at a time, for all pairs of ``shape`` at once; xs, ys: the values at each place, which broadcast to it."""
    left = [np.abs(y - gap) for y in ys]
    line = [np.zeros(shape, kind)]
    for y in left:
        line.append(line[-1] + y)
    spare, side = np.empty(shape, kind), np.empty(shape, kind)
    for x in xs:
        g, corner = np.abs(x - gap), line[0]
        line[0] = corner + g
        for j, y in enumerate(ys, 1):
            np.subtract(x, y, out=spare)
            np.abs(spare, out=spare)
            spare += corner
            np.add(line[j], g, out=side)
            np.minimum(spare, side, out=spare)
            np.add(line[j - 1], left[j - 1], out=side)
            np.minimum(spare, side, out=spare)
            corner, line[j], spare = line[j], spare, corner
    return line[-1]


def erp_batch(a: np.ndarray, b: np.ndarray, gap: float = 0, band: int | None = None) -> np.ndarray:
    """Edit distance with real penalty of rows of two matrices (one may have a single row, for all).

    Whole numbers of one length are bounded first: where the difference of areas, below every alignment, is also what the diagonal
    costs, no table is filled.
    """
    a, b = np.atleast_2d(a), np.atleast_2d(b)
    if band is not None or a.shape[1] != b.shape[1] or not a.size or not b.size or not a.dtype.kind == b.dtype.kind == "i" or not isinstance(gap, int):
        return _aligned(a, b, gap, band)
    n = max(len(a), len(b))
    out = np.empty(n, np.result_type(a, b, int))
    step = max(1, ROOM // (a.shape[1] + 1))
    for lo in range(0, n, step):
        x, y = (z if len(z) == 1 else z[lo : lo + step] for z in (a, b))
        steps = x - y
        area = np.abs(steps.sum(1))
        part = np.abs(steps, out=steps).sum(1)
        at = np.flatnonzero(part != area)
        if len(at):
            part[at] = _aligned(*(z if len(z) == 1 else z[at] for z in (x, y)), gap)
        out[lo : lo + step] = part
    return out


def _aligned(a: np.ndarray, b: np.ndarray, gap: float = 0, band: int | None = None) -> np.ndarray:
    """``erp_batch`` by the alignment table.

    A row of the alignment table is the running minimum of what comes from above, once the costs of gaps in ``b`` are
    taken off as prefix sums; so a batch of pairs needs one vector step for each value of ``a``.
    """
    n = max(len(a), len(b))
    wa, wb = a.shape[1], b.shape[1]
    kind = np.result_type(a, b, type(gap)) if a.size and b.size else np.int64
    out = np.empty(n, kind)
    if band is None and n >= MANY and kind.kind == "i":
        a, b = narrow(a, b, gap)
        for lo in range(0, n, TOGETHER):
            x, y = (np.ascontiguousarray((z if len(z) == 1 else z[lo : lo + TOGETHER]).T) for z in (a, b))
            m = min(TOGETHER, n - lo)
            out[lo : lo + m] = erp_cells(list(x), list(y), (m,), gap, np.result_type(x, y))
        return out
    step = max(1, ROOM // (wb + 1))
    for lo in range(0, n, step):
        x = a if len(a) == 1 else a[lo : lo + step]
        y = b if len(b) == 1 else b[lo : lo + step]
        m = min(step, n - lo)
        skip = np.zeros((len(y), wb + 1), kind)
        np.cumsum(np.abs(y - gap), axis=1, out=skip[:, 1:])
        row = np.broadcast_to(skip, (m, wb + 1)).copy()
        if band is not None:
            row[:, band + 1 :] = _far(kind)
        for i in range(wa):
            v = x[:, i : i + 1]
            best = row + np.abs(v - gap)
            np.minimum(best[:, 1:], row[:, :-1] + np.abs(v - y), out=best[:, 1:])
            if band is not None:
                best[:, : max(0, i + 1 - band)] = _far(kind)
                best[:, i + 2 + band :] = _far(kind)
            best -= skip
            np.minimum.accumulate(best, axis=1, out=best)
            best += skip
            if band is not None:
                best[:, : max(0, i + 1 - band)] = _far(kind)
                best[:, i + 2 + band :] = _far(kind)
            row = best
        out[lo : lo + m] = row[:, -1]
    return out


def _far(kind: np.dtype) -> float | int:
    return np.inf if np.issubdtype(kind, np.floating) else np.iinfo(np.int64).max // 4


def l1_batch(a: np.ndarray, b: np.ndarray, gap: float = 0) -> np.ndarray:
    return np.abs(np.atleast_2d(a) - np.atleast_2d(b)).sum(1)


def l2_batch(a: np.ndarray, b: np.ndarray, gap: float = 0) -> np.ndarray:
    return np.sqrt(((np.atleast_2d(a) - np.atleast_2d(b)).astype(float) ** 2).sum(1))


def area_batch(a: np.ndarray, b: np.ndarray, gap: float = 0) -> np.ndarray:
    return np.abs(np.atleast_2d(a).sum(1) - np.atleast_2d(b).sum(1))


@dataclass(frozen=True)
class Metric:
    """A kernel over rows, its SQL form for two array columns, and whether the difference of areas bounds it from below."""

    name: str
    batch: Callable[..., np.ndarray]
    sql: Callable[[str, str, int], str] | None
    area_bound: bool
    is_metric: bool
    integral: bool = True
    even: bool = True  # needs windows of one length


_registry: dict[str, Metric] = {}


def register(metric: Metric) -> Metric:
    _registry[metric.name] = metric
    return metric


def metric(name: str) -> Metric:
    if name not in _registry:
        raise KeyError(f"no metric {name!r}; there are {sorted(_registry)}")
    return _registry[name]


def erp_sql(a: str, b: str, gap: int = 0) -> str:
    """SQL for the distance of two arrays: a fold over the rows of the alignment table."""
    skip = f"aggregate({b}, array(cast(0 as bigint)), (s, y) -> concat(s, array(element_at(s, -1) + abs(y - {gap}))))"
    one = (
        f"aggregate(sequence(1, size({b})), array(row[0] + abs(x - {gap})), (done, j) -> concat(done, array(least("
        f"row[j - 1] + abs(x - {b}[j - 1]), row[j] + abs(x - {gap}), element_at(done, -1) + abs({b}[j - 1] - {gap})))))"
    )
    empty = f"aggregate({a}, cast(0 as bigint), (s, x) -> s + abs(x - {gap}))"
    return f"case when size({b}) = 0 then {empty} else element_at(aggregate({a}, {skip}, (row, x) -> {one}), -1) end"


#: Longest windows that ``erp_projected`` takes: Spark compiles no projection of over 100 columns, the structs' fields included.
PROJECTED = 23


def window_struct(window_id: str, w: str, n: int, gap: int = 0) -> Column:
    """struct(id, s, v0 to v<n - 1>) of a window without nulls: its id, its distance to nothing, and its values from ``gap`` on as doubles."""
    v = [(F.coalesce(F.col(w)[i], F.lit(0)) - gap).cast("double") for i in range(n)]
    s = F.expr(f"coalesce(cast(aggregate({w}, cast(0 as bigint), (s, x) -> s + abs(x - {gap})) as double), 0D)")
    return F.struct(F.coalesce(window_id, F.lit(0)).cast("long").alias("id"), s.alias("s"), *[x.alias(f"v{i}") for i, x in enumerate(v)])


def erp_projected(pairs: DataFrame, n: int) -> DataFrame:
    """(a_id, b_id, d) of windows of ``n`` values as ``window_struct`` columns (x, y): SQL alone, a projection for each diagonal of the alignment table.

    A cell holds what alignments up to it save against gaps alone: a matched pair saves |x| + |y| - |x - y|. The larger of two cells is
    (p + q + |p - q|) / 2: doubles, in which whole numbers stay exact up to 2**53, without a branch. Spark compiles a projection
    to a method of its own, which Java compiles in turn, only if it uses each column more than once; so ids ride in the structs.
    """
    larger = lambda p, q: f"({p} + {q} + abs({p} - {q})) * 0.5D"
    out = pairs.select("x", "y")
    for k in range(2 * n - 1):
        cells = []
        for i in range(max(0, k - n + 1), min(n, k + 1)):
            j = k - i
            saved = f"(abs(x.v{i}) + abs(y.v{j}) - abs(x.v{i} - y.v{j}))"
            sides = [f"c{i - 1}_{j}"] * (i > 0) + [f"c{i}_{j - 1}"] * (j > 0)
            if len(sides) == 2:
                cell = larger(f"({larger(*sides)})", f"(c{i - 1}_{j - 1} + {saved})")
            else:
                cell = larger(sides[0], saved) if sides else saved
            cells.append(cell if k == 2 * n - 2 else f"{cell} as c{i}_{j}")
        if k == 2 * n - 2:
            return out.selectExpr("x.id as a_id", "y.id as b_id", f"cast(x.s + y.s - ({cells[0]}) as bigint) as d")
        held = [f"c{i}_{k - 1 - i}" for i in range(n - 1) if 0 <= k - 1 - i < n - 1]  # the next diagonal's corners
        out = out.selectExpr("x", "y", *held, *cells)


def _fold(f: str) -> Callable[[str, str, int], str]:
    return lambda a, b, gap=0: f"aggregate(zip_with({a}, {b}, (x, y) -> {f}), cast(0 as bigint), (s, x) -> s + x)"


register(Metric("erp", erp_batch, erp_sql, True, True, even=False))
register(Metric("abs", l1_batch, _fold("abs(x - y)"), True, True))
register(Metric("l1", l1_batch, _fold("abs(x - y)"), True, True))
register(Metric("l2", l2_batch, lambda a, b, gap=0: f"sqrt(aggregate(zip_with({a}, {b}, (x, y) -> cast((x - y) * (x - y) as double)), cast(0 as double), (s, x) -> s + x))", False, True, integral=False))
register(Metric("area", area_batch, lambda a, b, gap=0: f"abs(aggregate({a}, cast(0 as bigint), (s, x) -> s + x) - aggregate({b}, cast(0 as bigint), (s, x) -> s + x))", True, False, even=False))


def pairs_distance(name: str, a: pd.Series | list, b: pd.Series | list, gap: float = 0, band: int | None = None) -> np.ndarray:
    """Distances of two equally long lists of windows, which are grouped by their lengths."""
    m = metric(name)
    a, b = list(a), list(b)
    out = np.zeros(len(a), np.int64 if m.integral else float)
    sizes: dict[tuple[int, int], list[int]] = {}
    for i, (x, y) in enumerate(zip(a, b, strict=True)):
        sizes.setdefault((len(x), len(y)), []).append(i)
    for (wa, wb), at in sizes.items():
        x = np.array([a[i] for i in at]).reshape(len(at), wa)
        y = np.array([b[i] for i in at]).reshape(len(at), wb)
        if not wa or not wb:
            if m.even:
                raise ValueError(f"{name} needs windows of one length")
            out[at] = np.abs((x if wa else y) - gap).sum(1) if name == "erp" else m.batch(x, y)
            continue
        if m.even and wa != wb:
            raise ValueError(f"{name} needs windows of one length")
        out[at] = m.batch(x, y, gap, band) if band is not None else m.batch(x, y, gap)
    return out


def distance(a: str | Column, b: str | Column, name: str = "erp", gap: float = 0, band: int | None = None) -> Column:
    """Arrow function for the distance of two array columns. Null windows give null."""
    kind = "long" if metric(name).integral else "double"

    def run(x: pd.Series, y: pd.Series) -> pd.Series:
        ok = x.notna() & y.notna()
        out = pd.Series(pd.array([pd.NA] * len(x), "Int64" if kind == "long" else "Float64"))
        out[ok.to_numpy()] = pairs_distance(name, x[ok], y[ok], gap, band)
        return out

    return pandas_udf(run, kind)(a, b)


def erp(a: str | Column, b: str | Column, gap: float = 0, band: int | None = None) -> Column:
    return distance(a, b, "erp", gap, band)


def area(w: str) -> Column:
    return F.expr(f"aggregate({w}, cast(0 as bigint), (s, x) -> s + x)")


def area_gap(a: str, b: str) -> Column:
    """Difference of areas, about which ERP varies."""
    return F.abs(area(a) - area(b))


def bounds(a: str, b: str, gap: int = 0) -> Column:
    """struct(lo, hi) around ERP of equally long windows: each step of an alignment costs its signed share of the area at least, and the diagonal is one alignment."""
    return F.struct(F.expr(f"abs({metric('area').sql(a, b, 0)[4:-1]} - {gap} * (size({a}) - size({b})))").alias("lo"), F.expr(metric("l1").sql(a, b, 0)).alias("hi"))


def register_sql(spark: SparkSession) -> None:
    """SQL names for the distances: ``erp(a, b)``, ``l1(a, b)``, ``l2(a, b)``, ``area_gap(a, b)``."""
    for name, kernel in (("erp", "erp"), ("l1", "l1"), ("l2", "l2"), ("area_gap", "area")):
        spark.udf.register(name, _sql_function(kernel))


def _sql_function(kernel: str):
    def run(x: pd.Series, y: pd.Series) -> pd.Series:
        return pd.Series(pairs_distance(kernel, x, y))

    return pandas_udf(run, "long" if metric(kernel).integral else "double")
