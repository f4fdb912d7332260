"""Chance that a changed object crossed a node's boundary, as column expressions, and its simulation."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import TreeConfig
from .distance import distance
from .distance import metric as kernel

#: A prime below 2**31: products of two residues fit a signed 64-bit integer in any SQL dialect.
PRIME = 2147483647


def _c(x: str | Column | float) -> Column:
    return F.col(x) if isinstance(x, str) else x if isinstance(x, Column) else F.lit(x)


def side(psi: str | Column, cut: str | Column) -> Column:
    """1 if the difference of pivot distances is within the cut, else 2."""
    return F.when(_c(psi) <= _c(cut), 1).otherwise(2)


def p_step(delta: str | Column, d1: str | Column, d2: str | Column, cut: str | Column | float = 0, form: str = "absolute") -> Column:
    """One-dimensional case: 0 up to half the gap to the boundary, 0.5 beyond. ``signed`` measures it from the object's own side."""
    d1, d2, cut = _c(d1), _c(d2), _c(cut)
    half = (cut + F.abs(d1 - d2)) / 2 if form == "absolute" else F.abs(d1 - d2 - cut) / 2
    return F.when(_c(delta) <= half, 0.0).otherwise(0.5)


def displacement(delta: str | Column, d1: str | Column, d2: str | Column, cut: str | Column | float = 0, form: str = "printed") -> Column:
    """Change in units of half the gap, times the closeness to the nearer pivot.

    ``centred`` measures the gap to the cut instead of to zero; ``plain`` leaves the closeness out. No change gives 0, and so
    does an object equal to a pivot; an object on the boundary that changed gives infinity.
    """
    delta, d1, d2 = (_c(x).cast("double") for x in (delta, d1, d2))
    gap = F.abs(d1 - d2 - _c(cut)) if form == "centred" else F.abs(d1 - d2)
    near, far = F.least(d1, d2), F.greatest(d1, d2)
    close = F.lit(1.0) if form == "plain" else F.when(far == 0, 1.0).otherwise(near / F.when(far == 0, F.lit(None)).otherwise(far))
    return F.when((delta == 0) | (close == 0), 0.0).when(gap == 0, float("inf")).otherwise(delta / (0.5 * F.when(gap == 0, F.lit(None)).otherwise(gap)) * close)


def p_cross(alpha: str | Column, config: TreeConfig = TreeConfig(), certain: Column | None = None) -> Column:
    """Ramp from 0 at ``tau1`` to 0.5 at ``tau2``; 0 where ``certain`` says that the boundary can't have been reached."""
    alpha = _c(alpha)
    ramp = F.when(alpha < config.tau1, 0.0).when(alpha > config.tau2, 0.5).otherwise(F.least(F.lit(0.5), (alpha - config.tau1) * config.slope))
    return ramp if certain is None else F.when(certain, 0.0).otherwise(ramp)


def cannot_cross(delta: str | Column, d1: str | Column, d2: str | Column, cut: str | Column | float) -> Column:
    """By the triangle inequality the difference of pivot distances moves by twice the change at most."""
    return 2 * _c(delta) < F.abs(_c(d1) - _c(d2) - _c(cut))


def p_table(alpha: str | Column, curve: list[tuple[float, float]]) -> Column:
    """Piecewise-linear chance through fitted points, constant beyond them."""
    alpha, points = _c(alpha), sorted(curve)
    out = F.lit(points[-1][1])
    for (x0, y0), (x1, y1) in reversed(list(zip(points, points[1:], strict=False))):
        out = F.when(alpha < x1, y0 + (alpha - x0) * ((y1 - y0) / (x1 - x0))).otherwise(out)
    return F.when(alpha < points[0][0], points[0][1]).otherwise(out)


def mixed(seed: int, *ids: str) -> str:
    """SQL, the same in any dialect, for a residue that looks random: ids are mixed in one by one with integer arithmetic."""
    h = str(seed % PRIME)
    for i in ids:
        h = f"(({h} * 48271 + ({i}) % {PRIME} + 1) % {PRIME})"
        h = f"(({h} * ({h} % 65536 + 1)) % {PRIME})"
    return f"(({h} * 69621 + 12345) % {PRIME})"


def mixed_values(seed: int, *ids: np.ndarray | int) -> np.ndarray:
    """The same residues in numpy."""
    h = np.asarray(seed % PRIME, np.int64)
    for i in ids:
        h = (h * 48271 + np.asarray(i, np.int64) % PRIME + 1) % PRIME
        h = (h * (h % 65536 + 1)) % PRIME
    return (h * 69621 + 12345) % PRIME


def uniform(seed: int, *ids: str) -> Column:
    """Portable uniform number in [0, 1)."""
    return F.expr(f"cast({mixed(seed, *ids)} as double) / {PRIME}")


def simulate(spark: SparkSession, samples: int | DataFrame, w: int, seed: int = 0, metric: str = "erp", change: str = "noise", bin_width: float = 1.0, cap: float = 40.0, form: str = "printed") -> DataFrame:
    """(bin, trials, crossings, p_hat, mean_alpha): Monte-Carlo crossing shares by displacement.

    Values are uniform integers of 0 to 1000, from portable uniforms. ``noise`` adds uniform noise of a random scale to each value;
    ``shift`` drops a random number of the oldest values and appends new ones; ``walk`` adds a random walk of a random scale.
    ``samples`` may be a table (id, a, b, s) of two pivots and an object instead of a number; then only the changes are made up.
    """
    u = lambda k, j: f"{mixed(seed + k, 'id', j)}"
    array = lambda k: F.expr(f"transform(sequence(0, {w - 1}), j -> {u(k, 'j')} % 1001)")
    given = spark.range(samples).select("id", array(1).alias("a"), array(2).alias("b"), array(3).alias("s")) if isinstance(samples, int) else samples
    base = given.select("id", "a", "b", "s", F.expr(f"cast(pow(2, {u(4, '0')} % 11) as bigint)").alias("scale"), F.expr(f"1 + {u(5, '0')} % {w}").alias("drop"))
    noise = f"({u(6, 'j')} % (2 * scale + 1) - scale)"
    new = {
        "noise": f"transform(s, (x, j) -> x + {noise})",
        "shift": f"concat(slice(s, drop + 1, {w}), transform(sequence(1, drop), j -> {u(7, 'j')} % 1001))",
        "walk": f"zip_with(s, aggregate(sequence(0, {w - 1}), cast(array() as array<bigint>), (t, j) -> concat(t, array(coalesce(try_element_at(t, -1), 0) + {noise}))), (x, y) -> x + y)",
    }[change]
    moved = base.withColumn("t", F.expr(new))
    between = (lambda x, y: F.expr(kernel(metric).sql(x, y, 0))) if metric in ("abs", "l1") else (lambda x, y: distance(x, y, metric))
    d = moved.select(*[between(x, y).alias(x + y) for x, y in (("s", "a"), ("s", "b"), ("t", "a"), ("t", "b"), ("s", "t"))])
    alpha = displacement("st", "sa", "sb", form=form)
    crossed = ((F.col("sa") <= F.col("sb")) != (F.col("ta") <= F.col("tb"))).cast("int")
    rows = d.select(F.least(alpha, F.lit(cap)).alias("alpha"), crossed.alias("crossed")).withColumn("bin", F.floor(F.col("alpha") / bin_width))
    return rows.groupBy("bin").agg(F.count("*").alias("trials"), F.sum("crossed").cast("long").alias("crossings"), F.avg("crossed").alias("p_hat"), F.avg("alpha").alias("mean_alpha"))


def fit_ramp(bins: DataFrame, low: float = 0.02, high: float = 0.4, least: int = 30, most: float = 17.0) -> DataFrame:
    """(tau1, tau2, slope, r2): a line through the bins of the rise, between the floor and the ceiling of the crossing share, and where it meets 0 and 0.5.

    Beyond ``most`` the share creeps up to 0.5 over a long tail that is no part of the rise.
    """
    middle = bins.where((F.col("trials") >= least) & F.col("p_hat").between(low, high) & (F.col("mean_alpha") <= most))
    line = middle.agg(F.regr_slope("p_hat", "mean_alpha").alias("slope"), F.regr_intercept("p_hat", "mean_alpha").alias("at0"), F.regr_r2("p_hat", "mean_alpha").alias("r2"))
    return line.select((-F.col("at0") / F.col("slope")).alias("tau1"), ((0.5 - F.col("at0")) / F.col("slope")).alias("tau2"), "slope", "r2")


def p_values(delta: np.ndarray, d1: np.ndarray, d2: np.ndarray, cut: float, config: TreeConfig) -> np.ndarray:
    """The chance in numpy, for the local kernels."""
    delta, d1, d2 = (np.asarray(x, float) for x in (delta, d1, d2))
    gap = np.abs(d1 - d2 - cut) if config.form == "centred" else np.abs(d1 - d2)
    near, far = np.minimum(d1, d2), np.maximum(d1, d2)
    close = np.ones_like(gap) if config.form == "plain" else np.where(far == 0, 1.0, near / np.where(far == 0, 1, far))
    with np.errstate(divide="ignore", invalid="ignore"):
        alpha = np.where((delta == 0) | (close == 0), 0.0, np.where(gap == 0, np.inf, delta / (0.5 * np.where(gap == 0, 1, gap)) * close))
    p = np.where(alpha < config.tau1, 0.0, np.where(alpha > config.tau2, 0.5, np.minimum(0.5, (alpha - config.tau1) * config.slope)))
    return np.where(2 * delta < np.abs(d1 - d2 - cut), 0.0, p) if config.safe else p


def register_sql(spark: SparkSession) -> None:
    """SQL functions ``displacement(delta, d1, d2)`` and ``p_cross(alpha)``, as expressions and not as Python."""
    spark.sql("create or replace temporary function displacement(delta double, d1 double, d2 double) returns double return case when delta = 0 or (least(d1, d2) = 0 and greatest(d1, d2) > 0) then 0D when d1 = d2 then double('infinity') else delta / (0.5D * abs(d1 - d2)) * least(d1, d2) / greatest(d1, d2) end")
    spark.sql("create or replace temporary function p_cross(alpha double) returns double return case when alpha < 0.8D then 0D when alpha > 16.8D then 0.5D else (alpha - 0.8D) / 32 end")


