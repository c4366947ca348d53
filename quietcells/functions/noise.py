"""Laplace noise as columns: from the system's secure source for what is released, replayable from a seed for tests and experiments."""

from __future__ import annotations

import os

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

DIGITS = 6


def _col(x: Column | str | int | float) -> Column:
    return x if isinstance(x, Column) else F.lit(x)


def uniform(seed: Column | int, cube: str, ident: Column) -> Column:
    """In (0, 1), from the first 48 bits of a digest of seed, cube and id: the same in every plan and engine."""
    text = F.concat(_col(seed).cast("string"), F.lit(f"|{cube}|"), ident.cast("string"))
    return (F.conv(F.substring(F.md5(text), 1, 12), 16, 10).cast("double") + 0.5) / F.lit(float(1 << 48))


def laplace(seed: Column | int, cube: str, ident: Column, scale: Column | float) -> Column:
    """Noise of the given scale, by inverting the distribution function."""
    u = uniform(seed, cube, ident)
    return F.round(-_col(scale) * F.signum(u - 0.5) * F.log(1 - 2 * F.abs(u - 0.5)), DIGITS)


def _secure_uniforms(rows: pd.Series) -> pd.Series:
    drawn = np.frombuffer(os.urandom(8 * len(rows)), np.uint64) >> np.uint64(12)
    return pd.Series((drawn.astype(float) + 0.5) / (1 << 52))


def secure_laplace(ident: Column, scale: Column | float, grid: float | None = None) -> Column:
    """Noise from the operating system's secure source, optionally snapped to a public grid.

    Not replayable: a frame that uses it is written once and read back before anybody sees it.
    """
    return _inverse(secure_uniform(ident), scale, grid)


def secure_uniform(ident: Column) -> Column:
    """In (0, 1), from the operating system's secure source, anew in every evaluation."""
    return F.pandas_udf(_secure_uniforms, "double").asNondeterministic()(ident)


def _inverse(u: Column, scale: Column | float, grid: float | None) -> Column:
    # The uniform number is drawn once for each row: the expression is bound before it is used twice.
    z = F.transform(F.array(u), lambda x: -_col(scale) * F.signum(x - 0.5) * F.log(1 - 2 * F.abs(x - 0.5)))[0]
    return F.round(z / grid) * grid if grid else F.round(z, DIGITS)


def gumbel(seed: Column | int, cube: str, ident: Column) -> Column:
    return F.round(-F.log(-F.log(uniform(seed, cube, ident))), DIGITS)


def sensitivity(operation: str, lo: float = 0.0, hi: float = 0.0) -> float:
    """Largest change by one record: 1 for a count, the larger bound for a clamped sum."""
    if operation == "count":
        return 1.0
    if operation == "sum":
        return max(abs(lo), abs(hi))
    raise ValueError(f"no sensitivity is known for {operation!r}")
