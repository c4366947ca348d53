"""The adaptive release: noisy cells, smoothing, regions, noisy regions; persisted as one folder."""

from __future__ import annotations

import json
from collections.abc import Callable
from dataclasses import asdict, dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .._store import discard, scratch, settle
from ..budget import split_budget
from ..domain import Axis, Domain
from ..interface import PartitionedTable, ProtectedTable, noisy
from ..operators.lsq import consistent_cells
from ..operators.queries import region_sums
from ..operators.regions import grow_regions, region_counts
from ..operators.smooth import smooth_curvature, smooth_gaussian, smooth_median

Smoother = Callable[[DataFrame, Domain], DataFrame]

SMOOTHERS: dict[str, Callable] = {"gaussian": smooth_gaussian, "median": smooth_median, "curvature": smooth_curvature}


@dataclass(frozen=True)
class Settings:
    """Everything a release depends on besides the records; all of it is published."""

    alpha: float = 0.2
    alpha1: float = 0.15
    smoother: str = "gaussian"
    sigma: float = 1.0
    radius: int = 1
    n_it: int = 5
    edge: str = "renormalise"
    d: float = 1.0
    xi: float = 6.0
    rule: str = "absolute"
    metric: str = "l2"


@dataclass
class Release:
    """What is published: noisy cells and regions, membership and settings.  There is no place for smoothed or exact values."""

    domain: Domain
    settings: Settings
    cells: DataFrame  # cell_id, c0.., y
    membership: DataFrame  # cell_id, region_id
    regions: DataFrame  # region_id, m, y

    def __post_init__(self) -> None:
        wanted = {"cells": {"cell_id", "y", *self.domain.coords}, "membership": {"cell_id", "region_id"}, "regions": {"region_id", "m", "y"}}
        for name, columns in wanted.items():
            if set(getattr(self, name).columns) != columns:
                raise ValueError(f"{name} must have exactly the columns {sorted(columns)}")

    @property
    def alpha2(self) -> float:
        return split_budget(self.settings.alpha, self.settings.alpha1)[1]

    def save(self, path: str) -> None:
        for name in ("cells", "membership", "regions"):
            getattr(self, name).write.mode("overwrite").parquet(f"{path}/{name}")
        note = json.dumps({"settings": asdict(self.settings), "axes": [asdict(a) for a in self.domain.axes]})
        self.cells.sparkSession.createDataFrame([(note,)], "manifest string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest")

    @staticmethod
    def load(spark: SparkSession, path: str) -> Release:
        note = json.loads(spark.read.text(f"{path}/manifest").first()[0])
        domain = Domain(tuple(Axis(**a) for a in note["axes"]))
        return Release(domain, Settings(**note["settings"]), *(spark.read.parquet(f"{path}/{n}") for n in ("cells", "membership", "regions")))


def smoothed(cells: DataFrame, domain: Domain, s: Settings) -> DataFrame:
    if s.smoother == "gaussian":
        return smooth_gaussian(cells, domain, s.sigma, s.radius, s.n_it, s.edge)
    if s.smoother == "median":
        return smooth_median(cells, domain, s.radius, s.n_it)
    return SMOOTHERS[s.smoother](cells, domain, n_it=s.n_it)


def adaptive_release(table: ProtectedTable, domain: Domain, settings: Settings = Settings(), path: str | None = None, smoother: Smoother | None = None, grower: Smoother | None = None) -> Release:
    """Releases ``table`` over ``domain``.

    One scan of the records: region counts are re-aggregated from the curator's exact cells,
    which stay in a scratch folder until the regions are out and are deleted then.  Noisy
    cells are committed before anything looks at them.  ``smoother`` and ``grower``
    replace the named strategies; ``levels`` adds noisy cubes of coarser cells (``hierarchy``).
    """
    part: PartitionedTable = table.partition(domain)
    alpha1, alpha2 = split_budget(settings.alpha, settings.alpha1)
    counts = part._curator_counts()
    spark = counts.sparkSession
    hidden = scratch(spark, "curator")
    try:
        exact = settle(counts, "curator", hidden)
        cells = part._released(exact, alpha1, "cells", "cell_id")
        sm = smoother(cells, domain) if smoother else smoothed(cells, domain, settings)
        grown = grower(sm, domain) if grower else grow_regions(sm, domain, settings.d, settings.xi, settings.rule, settings.metric)
        membership = settle(grown, "membership")
        regions = part._released(region_counts(exact, membership), alpha2, "regions", "region_id")
    finally:
        discard(spark, hidden)
    out = Release(domain, settings, cells, membership, regions)
    if path:
        out.save(path)
        return Release.load(spark, path)
    return out


def hierarchy(table: ProtectedTable, domain: Domain, levels: list[tuple[int, ...]], settings: Settings = Settings()) -> tuple[Release, DataFrame]:
    """An adaptive release, and noisy cubes of coarser cells beside it.

    A level merges ``factor`` neighbouring bands along every axis (1 keeps an axis as it is).
    The cell budget is shared out equally over the finest cells and the levels, since every
    record is counted once in each; regions get their budget as before.  Cubes come as
    (level, node_id, m, y), m being the cells under a node; level 0 is the finest.
    """
    part: PartitionedTable = table.partition(domain)
    alpha1, alpha2 = split_budget(settings.alpha, settings.alpha1)
    each = alpha1 / (len(levels) + 1)
    counts = part._curator_counts()
    spark = counts.sparkSession
    hidden = scratch(spark, "curator")
    try:
        exact = settle(counts, "curator", hidden)
        cells = part._released(exact, each, "cells", "cell_id")
        cubes = cells.select(F.lit(0).alias("level"), F.col("cell_id").alias("node_id"), F.lit(1).cast("long").alias("m"), "y")
        for k, factors in enumerate(levels, 1):
            merged = exact.groupBy(coarse(domain, factors).alias("node_id")).agg(F.sum("n").alias("n"), F.count("*").alias("m"))
            cube = part._released(merged, each, f"level{k}", "node_id")
            cubes = cubes.unionByName(cube.select(F.lit(k).alias("level"), "node_id", "m", "y"))
        membership = settle(grow_regions(smoothed(cells, domain, settings), domain, settings.d, settings.xi, settings.rule, settings.metric), "membership")
        regions = part._released(region_counts(exact, membership), alpha2, "regions", "region_id")
    finally:
        discard(spark, hidden)
    return Release(domain, settings, cells, membership, regions), cubes


def coarse(domain: Domain, factors: tuple[int, ...]) -> Column:
    """The row-major id of a cell's node in a grid of bands merged by ``factors``."""
    out = F.lit(0).cast("long")
    for c, size, f in zip(domain.coords, domain.shape, factors):
        out = out * (-(-size // f)) + F.floor(F.col(c) / f)
    return out.cast("long")


def hierarchy_totals(release: Release, cubes: DataFrame, factors: tuple[int, ...], level: int) -> DataFrame:
    """(node_id, x): a level's nodes fitted by inverse variances to their own counts and to the sums of the finest cells, which regions have made consistent before."""
    alpha1, alpha2 = split_budget(release.settings.alpha, release.settings.alpha1)
    each = alpha1 / (cubes.select("level").distinct().count())
    sums = region_sums(release.cells, release.membership, release.regions)
    fitted = consistent_cells(release.cells, release.membership, sums, each, alpha2).join(release.cells.drop("y"), "cell_id")
    below = fitted.groupBy(coarse(release.domain, factors).alias("node_id")).agg(F.sum("x").alias("below"))
    own = cubes.where(F.col("level") == level)
    return own.join(below, "node_id").select("node_id", ((F.col("y") * F.col("m") + F.col("below")) / (F.col("m") + 1)).alias("x"))


def release_regions(exact: DataFrame, membership: DataFrame, alpha2: float, seed: int | None = None) -> DataFrame:
    """region_id, m and noisy count of every region."""
    return noisy(region_counts(exact, membership), alpha2, seed, "regions", "region_id").drop("n")


def release_folder(spark: SparkSession, label: str = "release") -> str:
    return scratch(spark, label)


def marginal(release: Release, axes: list[int]) -> DataFrame:
    """Roll-up of the released cells over chosen axes; post-processing costs no budget."""
    keep = [release.domain.coords[i] for i in axes]
    return release.cells.groupBy(*keep).agg(F.sum("y").alias("y"), F.count("*").alias("m"))
