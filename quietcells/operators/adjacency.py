"""Which cells are connected: those whose distance is at most d."""

from __future__ import annotations

from itertools import product
from math import floor

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..domain import Domain

METRICS = {
    "l2": lambda o: sum(x * x for x in o) ** 0.5,
    "l1": lambda o: float(sum(map(abs, o))),
    "linf": lambda o: float(max(map(abs, o))),
}


def neighbour_offsets(ndim: int, d: float = 1.0, metric: str = "l2") -> list[tuple[int, ...]]:
    """Offsets to connected cells, the cell itself left out."""
    reach = range(-floor(d + 1e-9), floor(d + 1e-9) + 1)
    return [o for o in product(reach, repeat=ndim) if any(o) and METRICS[metric](o) <= d + 1e-9]


def edges(cells: DataFrame, domain: Domain, offsets: list[tuple[int, ...]], keep: tuple[str, ...] = ()) -> DataFrame:
    """(keep..., cell_id, neighbour_id) for all connected cells inside the domain; both directions."""
    steps = F.array(*[F.struct(*[F.lit(x).alias(f"d{i}") for i, x in enumerate(o)]) for o in offsets])
    moved = cells.select(*keep, "cell_id", *domain.coords, F.explode(steps).alias("s"))
    inside = F.lit(True)
    to = []
    for i, (c, n) in enumerate(zip(domain.coords, domain.shape)):
        to.append(F.col(c) + F.col(f"s.d{i}"))
        inside = inside & to[-1].between(0, n - 1)
    return moved.where(inside).select(*keep, "cell_id", domain.cell_id(to).alias("neighbour_id"))


def domain_edges(spark: SparkSession, domain: Domain, d: float = 1.0, metric: str = "l2") -> DataFrame:
    return edges(domain.frame(spark), domain, neighbour_offsets(len(domain.axes), d, metric))
