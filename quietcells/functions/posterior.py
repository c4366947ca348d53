"""The posterior-mean estimator: noise likelihoods of several observations on a flat prior.

An observation is (value, n1, b1, n2, b2): the true answer plus n1 noises of scale b1 and n2 of scale b2.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .noisepdf import deviation, logpdf

OBSERVATION = "struct<value: double, n1: int, b1: double, n2: int, b2: double>"
POINTS = 4001
#: Half-width of the grid beyond the observations, in deviations of the most exact one.
REACH = 14.0

Observation = tuple[float, int, float, int, float]


#: Observations of one descriptor set whose grids are worked on at once.
BATCH = 64

Descriptor = tuple[int, float, int, float]


def _grids(values: np.ndarray, noises: Sequence[Descriptor], lo: float | None, hi: float | None, points: int) -> np.ndarray:
    """One grid for each row of values."""
    exact = min(deviation(*n) for n in noises)
    low, high = values.min(axis=1), values.max(axis=1)
    a, b = low - REACH * exact, high + REACH * exact
    a, b = a if lo is None else np.maximum(a, lo), b if hi is None else np.minimum(b, hi)
    shut = a >= b  # the prior excludes what was observed: its nearest end decides
    if shut.any():
        below = shut & (lo is not None) & (high < (lo if lo is not None else 0))
        a = np.where(below, lo if lo is not None else a, np.where(shut, (hi if hi is not None else b) - exact, a))
        b = np.where(below, a + 1e-9 + exact, np.where(shut, hi if hi is not None else b, b))
    return np.linspace(a, b, points, axis=1)


def densities(values: np.ndarray, noises: Sequence[Descriptor], lo: float | None = None, hi: float | None = None, points: int = POINTS, slack: float = 0.0) -> tuple[np.ndarray, np.ndarray]:
    """Grids and posterior densities of rows of values that carry the same noises.

    ``slack`` > 0 widens the third and further observations (neighbours) by one more noise of that scale.
    """
    grid = _grids(values, noises, lo, hi, points)
    total = np.zeros(grid.shape)
    for k, (n1, b1, n2, b2) in enumerate(noises):
        if slack and k >= 2:
            n2, b2 = 1, slack
        total += logpdf(values[:, k : k + 1] - grid, n1, b1, n2, b2)
    p = np.exp(total - total.max(axis=1, keepdims=True))
    return grid, p / np.trapezoid(p, grid, axis=1)[:, None]


def density(obs: Sequence[Observation], **options) -> tuple[np.ndarray, np.ndarray]:
    """Grid and posterior density of one set of observations."""
    grid, p = densities(np.array([[o[0] for o in obs]]), [tuple(o[1:]) for o in obs], **options)
    return grid[0], p[0]


def mean(obs: Sequence[Observation], **options) -> float:
    grid, p = density(obs, **options)
    return float(np.trapezoid(grid * p, grid))


def interval(obs: Sequence[Observation], level: float = 0.95, kind: str = "central", **options) -> tuple[float, float]:
    """Central interval, or the shortest one (``kind="highest"``)."""
    return _cut(*density(obs, **options), level, kind)


def _cut(grid: np.ndarray, p: np.ndarray, level: float, kind: str) -> tuple[float, float]:
    mass = np.concatenate(([0.0], np.cumsum((p[1:] + p[:-1]) / 2 * np.diff(grid))))
    mass /= mass[-1]
    if kind == "central":
        return float(np.interp((1 - level) / 2, mass, grid)), float(np.interp((1 + level) / 2, mass, grid))
    starts = np.linspace(0, 1 - level, 401)
    lo, hi = np.interp(starts, mass, grid), np.interp(starts + level, mass, grid)
    best = int((hi - lo).argmin())
    return float(lo[best]), float(hi[best])


def trace(obs: Sequence[Observation], **options) -> list[float]:
    """Estimates after the first, the first two, ... observations."""
    return [mean(obs[: k + 1], **options) for k in range(len(obs))]


def posterior_udf(level: float | None = 0.95, kind: str = "central", **options):
    """Arrow-batched UDF: array of observations to (mean, lo, hi); no interval without a level.  Rows with the same noises are worked on together."""

    @F.pandas_udf("mean double, lo double, hi double")
    def estimate(observations: pd.Series) -> pd.DataFrame:
        rows = [[(o["n1"], o["b1"], o["n2"], o["b2"]) for o in row] for row in observations]
        alike: dict[tuple, list[int]] = {}
        for i, noises in enumerate(rows):
            alike.setdefault(tuple(noises), []).append(i)
        out = np.full((len(rows), 3), np.nan)
        for noises, at in alike.items():
            values = np.array([[o["value"] for o in observations.iloc[i]] for i in at], float)
            for k in range(0, len(at), BATCH):
                grid, p = densities(values[k : k + BATCH], noises, **options)
                some = at[k : k + BATCH]
                out[some, 0] = np.trapezoid(grid * p, grid, axis=1)
                if level is not None:
                    out[some, 1:] = [_cut(g, q, level, kind) for g, q in zip(grid, p)]
        found = pd.DataFrame(out, columns=["mean", "lo", "hi"])
        return found if level is not None else found.astype({"lo": object, "hi": object}).assign(lo=None, hi=None)

    return estimate


def trace_udf(**options):
    @F.pandas_udf("array<double>")
    def estimate(observations: pd.Series) -> pd.Series:
        return pd.Series([trace([(o["value"], o["n1"], o["b1"], o["n2"], o["b2"]) for o in row], **options) for row in observations])

    return estimate


#: Points of a shift table on each side of zero.
SHIFT_POINTS = 160


def _shifts(n_in: int, n_sib: int, b1: float, b2: float) -> tuple[float, list[float]]:
    first, second = (n_in, b1, 0, b2), (n_sib, b1, 1, b2)
    step = 12 * (deviation(*first) + deviation(*second)) / SHIFT_POINTS
    shifts = [0.0]
    for k in range(1, SHIFT_POINTS + 1, 40):
        values = np.array([[0.0, j * step] for j in range(k, min(k + 40, SHIFT_POINTS + 1))])
        grid, p = densities(values, [first, second], points=2001)
        shifts += np.trapezoid(grid * p, grid, axis=1).tolist()
    return float(step), [float(s) for s in shifts]


def shift_rows(descriptors: DataFrame, b1: float, b2: float) -> DataFrame:
    """(n_in, n_sib, step, shifts): with a flat prior and two observations the estimate is the first plus an odd function of their difference.

    One row for each distinct descriptor, made where it falls; a query's estimate is then an interpolation in generated code.
    """

    def rows(batches):
        for some in batches:
            made = [_shifts(int(a), int(b), b1, b2) for a, b in zip(some["n_in"], some["n_sib"])]
            yield some.assign(step=[m[0] for m in made], shifts=[m[1] for m in made])

    return descriptors.select("n_in", "n_sib").mapInPandas(rows, "n_in long, n_sib long, step double, shifts array<double>")


def shift_table(spark: SparkSession, descriptors: Sequence[tuple[int, int]], b1: float, b2: float) -> DataFrame:
    """The same for a list of descriptors."""
    return shift_rows(spark.createDataFrame(sorted(set(descriptors)), "n_in long, n_sib long"), b1, b2)


def shifted(direct: Column, complement: Column, step: Column, shifts: Column) -> Column:
    """The estimate by interpolation in a shift table's row."""
    delta = complement - direct
    at = F.least(F.abs(delta) / step, F.lit(SHIFT_POINTS - 1e-9))
    low = F.floor(at).cast("int")
    a, b = F.get(shifts, low), F.get(shifts, low + 1)
    return direct + F.signum(delta) * (a + (b - a) * (at - low))
