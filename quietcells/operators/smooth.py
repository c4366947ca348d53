"""Denoising of released counts; the result guides the growing of regions and is never published.

Frames are (by..., cell_id, c0.., value).  ``by`` names columns of independent runs that are smoothed side by side.
"""

from __future__ import annotations

from itertools import product

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..domain import Domain


def gaussian_kernel(sigma: float = 1.0, radius: int = 1) -> list[float]:
    w = [float(np.exp(-(k * k) / (2 * sigma * sigma))) for k in range(-radius, radius + 1)]
    return [x / sum(w) for x in w]


def fuse_kernel(kernel: list[float], passes: int) -> list[float]:
    """One kernel for several passes: exact with reflecting edges, and away from edges otherwise."""
    out = [1.0]
    for _ in range(passes):
        out = np.convolve(out, kernel).tolist()
    return out


def _along(frame: DataFrame, domain: Domain, axis: int, kernel: list[float], edge: str, value: str, by: tuple[str, ...]) -> DataFrame:
    """One weighted average along one axis."""
    radius = len(kernel) // 2
    keys = [*by, *[c for i, c in enumerate(domain.coords) if i != axis]]
    c, n = domain.coords[axis], domain.shape[axis]
    if edge == "renormalise" and keys:
        line = W.partitionBy(*keys).orderBy(c)
        total, weight = F.lit(0.0), F.lit(0.0)
        for k, w in zip(range(-radius, radius + 1), kernel):
            there = F.col(value) if k == 0 else F.lag(value, -k).over(line) if k < 0 else F.lead(value, k).over(line)
            total = total + F.coalesce(there, F.lit(0.0)) * w
            weight = weight + F.when(there.isNull(), 0.0).otherwise(w)
        return frame.withColumn(value, total / weight)
    # Every cell sends its weighted value to the cells that look at it, directly or mirrored at an edge.
    sent = []
    for k, w in zip(range(-radius, radius + 1), kernel):
        places = [F.col(c) - k]
        if edge == "reflect":
            places += [-1 - F.col(c) - k, 2 * n - 1 - F.col(c) - k]
        sent += [F.struct(p.cast("int").alias("to"), F.lit(float(w)).alias("w")) for p in places]
    moved = frame.select(*by, *domain.coords, value, F.explode(F.array(*sent)).alias("s")).where(F.col("s.to").between(0, n - 1))
    moved = moved.withColumn(c, F.col("s.to"))
    out = moved.groupBy(*by, *domain.coords).agg((F.sum(F.col("s.w") * F.col(value)) / F.sum("s.w")).alias(value))
    return out.withColumn("cell_id", domain.cell_id()).select(*by, "cell_id", *domain.coords, value)


def smooth_gaussian(cells: DataFrame, domain: Domain, sigma: float = 1.0, radius: int = 1, n_it: int = 5, edge: str = "renormalise", value: str = "y", by: tuple[str, ...] = (), fused: bool = False) -> DataFrame:
    """``n_it`` passes of a separable Gaussian filter; 0 passes are the identity."""
    if edge not in ("renormalise", "reflect"):
        raise ValueError(f"unknown edge rule {edge!r}")
    out = cells.select(*by, "cell_id", *domain.coords, F.col(value).alias("sm"))
    kernel = gaussian_kernel(sigma, radius)
    if fused and edge == "reflect" and n_it and len(fuse_kernel(kernel, n_it)) // 2 < min(domain.shape):
        kernel, n_it = fuse_kernel(kernel, n_it), 1
    for _ in range(n_it):
        for axis in range(len(domain.axes)):
            out = _along(out, domain, axis, kernel, edge, "sm", by)
    return out


def _neighbourhood(cells: DataFrame, domain: Domain, offsets: list[tuple[int, ...]], value: str, by: tuple[str, ...]) -> DataFrame:
    """(by..., cell_id, coords, o, v): every cell's value delivered to the cells at each offset, o being the offset as the receiver sees it."""
    sent = F.array(*[F.struct(*[F.lit(-o[i]).alias(f"d{i}") for i in range(len(o))], F.lit(n).alias("o")) for n, o in enumerate(offsets)])
    moved = cells.select(*by, *domain.coords, F.col(value).alias("v"), F.explode(sent).alias("s"))
    inside = F.lit(True)
    for i, (c, n) in enumerate(zip(domain.coords, domain.shape)):
        moved = moved.withColumn(c, F.col(c) + F.col(f"s.d{i}"))
        inside = inside & F.col(c).between(0, n - 1)
    moved = moved.where(inside)
    return moved.select(*by, domain.cell_id().alias("cell_id"), *domain.coords, F.col("s.o").alias("o"), "v")


def smooth_median(cells: DataFrame, domain: Domain, radius: int = 1, n_it: int = 1, value: str = "y", by: tuple[str, ...] = ()) -> DataFrame:
    """Median over the box of the given radius, cut at the domain's edge."""
    out = cells.select(*by, "cell_id", *domain.coords, F.col(value).alias("sm"))
    box = list(product(range(-radius, radius + 1), repeat=len(domain.axes)))
    for _ in range(n_it):
        near = _neighbourhood(out, domain, box, "sm", by)
        out = near.groupBy(*by, "cell_id", *domain.coords).agg(F.percentile("v", 0.5).alias("sm"))
    return out


def smooth_curvature(cells: DataFrame, domain: Domain, dt: float = 0.1, n_it: int = 5, value: str = "y", by: tuple[str, ...] = ()) -> DataFrame:
    """Explicit steps of curvature motion of the level sets (two axes): level lines shorten, so bumps of noise go first."""
    if len(domain.axes) != 2:
        raise ValueError("curvature smoothing is defined for two axes")
    out = cells.select(*by, "cell_id", *domain.coords, F.col(value).alias("sm"))
    box = list(product((-1, 0, 1), repeat=2))
    for _ in range(n_it):
        near = _neighbourhood(out, domain, box, "sm", by)
        got = near.groupBy(*by, "cell_id", *domain.coords).agg(*[F.max(F.when(F.col("o") == n, F.col("v"))).alias(f"v{n}") for n in range(9)])

        def at(i: int, j: int):
            """Neighbours beyond the edge repeat the cell nearest to them."""
            n, row, col, mid = (f"v{3 * a + b}" for a, b in ((i + 1, j + 1), (i + 1, 1), (1, j + 1), (1, 1)))
            return F.coalesce(*[F.col(x) for x in (n, row, col, mid)])

        u = F.col("v4")
        x, y = (at(1, 0) - at(-1, 0)) / 2, (at(0, 1) - at(0, -1)) / 2
        xx, yy = at(1, 0) - 2 * u + at(-1, 0), at(0, 1) - 2 * u + at(0, -1)
        xy = (at(1, 1) - at(1, -1) - at(-1, 1) + at(-1, -1)) / 4
        got = got.select(*by, "cell_id", *domain.coords, u.alias("u"), x.alias("x"), y.alias("yy1"), xx.alias("xx"), yy.alias("yy2"), xy.alias("xy"))
        x, y, xx, yy, xy = (F.col(c) for c in ("x", "yy1", "xx", "yy2", "xy"))
        speed = (xx * y * y - 2 * x * y * xy + yy * x * x) / (x * x + y * y + F.lit(1e-6))
        out = got.select(*by, "cell_id", *domain.coords, (F.col("u") + dt * speed).alias("sm"))
    return out
