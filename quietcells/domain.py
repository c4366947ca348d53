"""Public, data-independent domains: ordered axes of bands and the cells they span."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from math import prod

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Axis:
    """One axis.  ``band`` is a SQL expression of the band's number; numbers outside 0..size-1 are clamped or dropped, null rows are dropped."""

    name: str
    band: str
    size: int
    outside: str = "clamp"

    @staticmethod
    def numeric(column: str, lo: float, width: float, size: int, outside: str = "clamp") -> Axis:
        return Axis(column, f"floor((CAST({column} AS DOUBLE) - {lo}) / {width})", size, outside)

    @staticmethod
    def labels(column: str, values: Sequence[str], outside: str = "drop") -> Axis:
        """One band for each declared label, in the declared order."""
        cases = " ".join(f"WHEN '{v.replace(chr(39), chr(39) * 2)}' THEN {i}" for i, v in enumerate(values))
        return Axis(column, f"CASE {column} {cases} ELSE -1 END", len(values), outside)

    def column(self) -> Column:
        c = F.expr(self.band).cast("int")
        # greatest and least skip nulls, so null bands are kept null here.
        return F.when(c.isNotNull(), F.greatest(F.lit(0), F.least(F.lit(self.size - 1), c))) if self.outside == "clamp" else c


@dataclass(frozen=True)
class Domain:
    axes: tuple[Axis, ...]

    @property
    def shape(self) -> tuple[int, ...]:
        return tuple(a.size for a in self.axes)

    @property
    def size(self) -> int:
        return prod(self.shape)

    @property
    def coords(self) -> list[str]:
        return [f"c{i}" for i in range(len(self.axes))]

    def strides(self) -> list[int]:
        """Row-major: the last axis moves fastest."""
        return [prod(self.shape[i + 1 :]) for i in range(len(self.axes))]

    def cell_id(self, coords: Sequence[Column] | None = None) -> Column:
        coords = coords or [F.col(c) for c in self.coords]
        total = F.lit(0).cast("long")
        for c, s in zip(coords, self.strides()):
            total = total + c.cast("long") * s
        return total

    def coordinates(self, cell_id: Column) -> list[Column]:
        return [(F.floor(cell_id / s) % n).cast("int").alias(c) for c, s, n in zip(self.coords, self.strides(), self.shape)]

    def encode(self, df: DataFrame) -> DataFrame:
        """``cell_id`` of every row that lies in the domain; other columns are pruned from the scan."""
        bands = df.select(*[a.column().alias(c) for a, c in zip(self.axes, self.coords)])
        inside = F.lit(True)
        for a, c in zip(self.axes, self.coords):
            inside = inside & F.col(c).isNotNull()
            if a.outside == "drop":
                inside = inside & F.col(c).between(0, a.size - 1)
        return bands.where(inside).select(self.cell_id().alias("cell_id"))

    def frame(self, spark: SparkSession) -> DataFrame:
        """All cells, empty ones too: cell_id and coordinates, from the declared shape alone."""
        return spark.range(self.size).select(F.col("id").alias("cell_id"), *self.coordinates(F.col("id")))
