"""Least-squares consistency: the closed form for cells and regions, and a general conjugate-gradient solver."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .._store import settle


def correction(alpha1: float | Column | None = None, alpha2: float | Column | None = None) -> Column:
    """What every cell of a region gets: the region's residual shared out.  With budgets, shares follow the noise's variances."""
    residual = F.col("y_p") - F.col("sum_y")
    if alpha1 is None:
        return residual / (F.col("m") + 1)
    a1, a2 = (a if isinstance(a, Column) else F.lit(float(a)) for a in (alpha1, alpha2))
    v_cell, v_region = 2 / (a1 * a1), 2 / (a2 * a2)
    return residual * v_cell / (v_region + F.col("m") * v_cell)


def consistent_cells(cells: DataFrame, membership: DataFrame, sums: DataFrame, alpha1=None, alpha2=None, by: tuple[str, ...] = ()) -> DataFrame:
    """(by..., cell_id, x): cells adjusted so that they add up with their region; unweighted, or weighted where budgets are given."""
    held = cells.join(membership, [*by, "cell_id"]).join(sums, [*by, "region_id"])
    return held.select(*by, "cell_id", (F.col("y") + correction(alpha1, alpha2)).alias("x"))


def least_squares(strategy: DataFrame, y: DataFrame, tol: float = 1e-9, max_rounds: int = 200) -> DataFrame:
    """(cell_id, x) minimising |A x - y|, for A in long form (row_id, cell_id, a) and y as (row_id, y): conjugate gradients on the normal equations.

    Vectors are frames; two scalars a round reach the driver.
    """
    a = settle(strategy.select("row_id", "cell_id", "a"), "lsq-a")

    def forward(v: DataFrame) -> DataFrame:
        return a.join(v, "cell_id").groupBy("row_id").agg(F.sum(F.col("a") * F.col("v")).alias("u"))

    def back(u: DataFrame) -> DataFrame:
        return a.join(u, "row_id").groupBy("cell_id").agg(F.sum(F.col("a") * F.col("u")).alias("v"))

    start = back(y.select("row_id", F.col("y").alias("u")))
    state = settle(start.select("cell_id", F.lit(0.0).alias("x"), F.col("v").alias("r"), F.col("v").alias("p")), "lsq-0")
    rr = first = state.agg(F.sum(F.col("r") * F.col("r"))).first()[0] or 0.0
    for n in range(max_rounds):
        if rr <= tol * tol * max(first, 1e-300):
            break
        q = back(forward(state.select("cell_id", F.col("p").alias("v")))).withColumnRenamed("v", "q")
        both = settle(state.join(q, "cell_id"), f"lsq-q{n}")
        pq = both.agg(F.sum(F.col("p") * F.col("q"))).first()[0]
        step = rr / pq
        moved = both.select("cell_id", (F.col("x") + step * F.col("p")).alias("x"), (F.col("r") - step * F.col("q")).alias("r"), "p")
        new = moved.agg(F.sum(F.col("r") * F.col("r"))).first()[0]
        state = settle(moved.select("cell_id", "x", "r", (F.col("r") + new / rr * F.col("p")).alias("p")), f"lsq-{n + 1}")
        rr = new
    return state.select("cell_id", "x")


def strategy_matrix(membership: DataFrame) -> DataFrame:
    """Cells and regions as a long matrix: rows ``c<cell>`` and ``r<region>``."""
    cell = membership.select(F.concat(F.lit("c"), F.col("cell_id")).alias("row_id"), "cell_id", F.lit(1.0).alias("a"))
    region = membership.select(F.concat(F.lit("r"), F.col("region_id")).alias("row_id"), "cell_id", F.lit(1.0).alias("a"))
    return cell.unionByName(region)


def strategy_answers(cells: DataFrame, regions: DataFrame) -> DataFrame:
    return cells.select(F.concat(F.lit("c"), F.col("cell_id")).alias("row_id"), "y").unionByName(regions.select(F.concat(F.lit("r"), F.col("region_id")).alias("row_id"), "y"))
