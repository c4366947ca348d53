"""Densities of sums of Laplace noises: n1 terms of scale b1 plus n2 terms of scale b2."""

from __future__ import annotations

from math import comb, exp, factorial, lgamma, log, pi, sqrt

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .noise import laplace

#: Terms up to which the polynomial form is used.
POLYNOMIAL_TERMS = 40
#: Points of the grid of an inverted characteristic function.
GRID_POINTS = 1 << 15


def _log_coefficients(n: int) -> list[float]:
    """Logs of the coefficients of t**(n - 1 - k), k = 0..n-1, in (density * b * exp(t)), t = |z| / b."""
    return [log(comb(n - 1, k)) - k * log(2) + lgamma(n + k) - n * log(2) - 2 * lgamma(n) for k in range(n)]


def iid_logpdf(z: np.ndarray, n: int, b: float) -> np.ndarray:
    """Log-density of a sum of n Laplace noises of scale b."""
    t = np.abs(np.asarray(z, float)) / b
    powers = np.arange(n - 1, -1, -1)
    with np.errstate(divide="ignore", invalid="ignore"):
        terms = np.array(_log_coefficients(n))[:, None] + np.where(powers[:, None] == 0, 0.0, powers[:, None] * np.log(t.ravel())[None, :])
    top = terms.max(axis=0)
    return (top + np.log(np.exp(terms - top).sum(axis=0)) - t.ravel() - log(b)).reshape(t.shape)


def laplace_sum_pdf(z: Column, n: int, b: float) -> Column:
    """The same density as a column: a polynomial in |z| / b by Horner's rule (n up to 20)."""
    if not 1 <= n <= 20:
        raise ValueError("the column form is for 1 to 20 terms")
    t = F.abs(z) / b
    poly = F.lit(0.0)
    for c in map(exp, _log_coefficients(n)):
        poly = poly * t + c
    return poly * F.exp(-t) / b


def laplace_sum_sql(z: str, n: int, b: float) -> str:
    """The same density as SQL text."""
    t = f"(abs({z}) / {b!r})"
    poly = "0.0"
    for c in map(exp, _log_coefficients(n)):
        poly = f"({poly} * {t} + {c!r})"
    return f"({poly} * exp(-{t}) / {b!r})"


def mixed_sum_pdf(z: np.ndarray, s: int, b1: float, b2: float) -> np.ndarray:
    """Density of s noises of scale b1 plus one of b2, by partial fractions of the characteristic function.

    Each step removes one factor of scale b1.  Exact for well separated scales; for scales
    within a third of each other, or many terms, the inverted form is used instead.
    """
    if b1 == b2:
        return np.exp(iid_logpdf(z, s + 1, b1))
    if s > 40 or 2 / 3 < b1 / b2 < 3 / 2:
        return np.exp(logpdf(z, s, b1, 1, b2))
    f = np.exp(iid_logpdf(z, 1, b2))
    for n in range(1, s + 1):
        f = (b1**2 * np.exp(iid_logpdf(z, n, b1)) - b2**2 * f) / (b1**2 - b2**2)
    return f


def deviation(n1: int, b1: float, n2: int, b2: float) -> float:
    """Standard deviation; the variance of one noise is 2 b**2."""
    return sqrt(2 * (n1 * b1 * b1 + n2 * b2 * b2))


_TABLES: dict[tuple, tuple[float, np.ndarray]] = {}


def _inverted(n1: int, b1: float, n2: int, b2: float) -> tuple[float, np.ndarray]:
    """The inverted density of a descriptor, kept for the process' further use."""
    key = (n1, b1, n2, b2)
    if key not in _TABLES:
        if len(_TABLES) > 4096:
            _TABLES.clear()
        _TABLES[key] = _invert(*key)
    return _TABLES[key]


def _invert(n1: int, b1: float, n2: int, b2: float) -> tuple[float, np.ndarray]:
    """Step and log-density on 0, step, ... from the characteristic function, evaluated in log space; tails go on with the last reliable slope."""
    half = 40 * deviation(n1, b1, n2, b2)
    step = 2 * half / GRID_POINTS
    t = pi * np.arange(GRID_POINTS // 2 + 1) / half
    phi = np.exp(-n1 * np.log1p((b1 * t) ** 2) - n2 * np.log1p((b2 * t) ** 2))
    density = np.fft.irfft(phi, GRID_POINTS)[: GRID_POINTS // 2] / step
    good = int(np.argmax(density < density[0] * 1e-9)) or len(density)
    out = np.log(np.maximum(density[:good], 1e-300))
    return step, out


#: Largest factor by which partial fractions may enlarge rounding errors.
AMPLIFIED = 1e4


def _split_off(z: np.ndarray, s: int, b1: float, b2: float) -> np.ndarray:
    """Log-density of s noises of scale b1 plus one of b2, by partial fractions in closed form."""
    r = b2**2 / (b2**2 - b1**2)
    t, out = z / b1, np.zeros(z.shape)
    poly = np.zeros(0)
    for n in range(1, s + 1):
        own = np.exp(np.array(_log_coefficients(n)))  # of t**(n - 1), ..., t**0
        poly = np.concatenate(([0.0], r * poly)) + (1 - r) * own
    for c in poly:
        out = out * t + c
    return np.log(np.maximum(r**s * np.exp(iid_logpdf(z, 1, b2)) + out * np.exp(-t) / b1, 1e-300))


def _cubic(z: np.ndarray, step: float, table: np.ndarray) -> np.ndarray:
    """A table on 0, step, ... of an even function, by cubic interpolation."""
    at = np.minimum(z / step, len(table) - 1)
    i = np.clip(np.floor(at).astype(np.int64), 0, len(table) - 3)
    x = at - i
    a, b, c, d = (table[np.abs(i + k)] for k in (-1, 0, 1, 2))
    return b + x * ((c - a) / 2 + x * (a - 2.5 * b + 2 * c - d / 2 + x * ((d - a) / 2 + 1.5 * (b - c))))


def logpdf(z: np.ndarray, n1: int, b1: float, n2: int = 0, b2: float = 1.0) -> np.ndarray:
    """Log-density of any descriptor: closed forms for few terms, else inverted from the characteristic function."""
    z = np.abs(np.asarray(z, float))
    if n1 == 0:
        n1, b1, n2 = n2, b2, 0
    elif n2 and b1 == b2:
        n1, n2 = n1 + n2, 0
    if n2 == 0 and n1 <= POLYNOMIAL_TERMS:
        return iid_logpdf(z, n1, b1)
    if n2 == 1 and n1 <= 20 and abs(b2**2 / (b2**2 - b1**2)) ** n1 < AMPLIFIED:
        return _split_off(z, n1, b1, b2)
    step, table = _inverted(n1, b1, n2, b2 if n2 else 1.0)
    reach = step * (len(table) - 1)
    slope = min(-1e-12, (table[-1] - table[-2]) / step)
    return _cubic(z, step, table) + slope * np.maximum(0, z - reach)


def normal_logpdf(z: np.ndarray, n1: int, b1: float, n2: int = 0, b2: float = 1.0) -> np.ndarray:
    """The limit for many terms."""
    sd = deviation(n1, b1, n2, b2)
    return -0.5 * (np.asarray(z, float) / sd) ** 2 - log(sd * sqrt(2 * pi))


def simulated_pdf(spark: SparkSession, n1: int, b1: float, n2: int = 0, b2: float = 1.0, draws: int = 100_000, step: float = 1.0, seed: int = 42, ids: DataFrame | None = None) -> DataFrame:
    """(bin, z, density): a histogram of seeded draws of the sum; draws are made and counted where they fall.

    There is one draw for each row of ``ids`` (a column ``id``) where that is given.
    """
    draws = draws if ids is None else ids.count()
    total = F.lit(0.0)
    for k in range(n1):
        total = total + laplace(seed, f"pdf1-{k}", F.col("id"), b1)
    for k in range(n2):
        total = total + laplace(seed, f"pdf2-{k}", F.col("id"), b2)
    bins = (spark.range(draws) if ids is None else ids).select(F.floor(total / step).cast("long").alias("bin"))
    return bins.groupBy("bin").agg((F.count("*") / (draws * step)).alias("density")).select("bin", ((F.col("bin") + 0.5) * step).alias("z"), "density")


def simulated_logpdf(n1: int, b1: float, n2: int, b2: float, draws: int = 400_000, bins: int = 400, seed: int = 42) -> tuple[np.ndarray, np.ndarray]:
    """Bin middles and densities of a simulation on the driver; a sum of n noises is a difference of two gamma draws."""
    rng = np.random.default_rng(seed)
    total = np.zeros(draws)
    for n, b in ((n1, b1), (n2, b2)):
        if n:
            total += b * (rng.gamma(n, size=draws) - rng.gamma(n, size=draws))
    density, edge = np.histogram(total, bins=bins, density=True)
    return (edge[1:] + edge[:-1]) / 2, density


def pdf_distance(z: np.ndarray, density: np.ndarray, n1: int, b1: float, n2: int = 0, b2: float = 1.0) -> tuple[float, float]:
    """Largest difference and total variation between a binned density and the exact one."""
    exact = np.exp(logpdf(z, n1, b1, n2, b2))
    width = float(np.diff(z).mean())
    return float(np.abs(density - exact).max()), float(np.abs(density - exact).sum() * width / 2)


def gamma_ratio(n: int) -> float:
    """Density of a sum of n unit noises at zero: C(2n - 2, n - 1) / 2**(2n - 1)."""
    return factorial(2 * n - 2) / factorial(n - 1) ** 2 / 2 ** (2 * n - 1)
