"""SQL surface: scalar functions, an aggregate and table functions."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from .noisepdf import iid_logpdf
from .posterior import OBSERVATION, interval, mean


def _observation(o) -> tuple:
    return (o["value"], o["n1"], o["b1"], o["n2"], o["b2"])


def register(spark: SparkSession) -> None:
    """Adds qc_laplace, qc_laplace_sum_pdf, qc_posterior_mean, qc_posterior_interval, qc_combine, qc_box_cells and qc_grow to a session."""
    from ..operators.adjacency import neighbour_offsets
    from ..operators.regions import components_array

    # Pure SQL functions: they are inlined into plans.
    spark.sql(
        """CREATE OR REPLACE TEMPORARY FUNCTION qc_uniform(id STRING, cube STRING, seed INT) RETURNS DOUBLE
        RETURN (CAST(conv(substring(md5(concat(CAST(seed AS STRING), '|', cube, '|', id)), 1, 12), 16, 10) AS DOUBLE) + 0.5D) / 281474976710656D"""
    )
    spark.sql(
        """CREATE OR REPLACE TEMPORARY FUNCTION qc_laplace(id STRING, cube STRING, scale DOUBLE, seed INT) RETURNS DOUBLE
        RETURN round(-scale * signum(qc_uniform(id, cube, seed) - 0.5D) * ln(1 - 2 * abs(qc_uniform(id, cube, seed) - 0.5D)), 6)"""
    )

    def sum_pdf(z: pd.Series, n: pd.Series, b: pd.Series) -> pd.Series:
        out = pd.Series(np.zeros(len(z)), index=z.index)
        for (k, s), rows in z.groupby([n, b]):
            out[rows.index] = np.exp(iid_logpdf(rows.to_numpy(), int(k), float(s)))
        return out

    def posterior_mean(obs: pd.Series) -> pd.Series:
        return pd.Series([mean([_observation(o) for o in row]) for row in obs])

    def posterior_interval(obs: pd.Series, level: pd.Series) -> pd.DataFrame:
        return pd.DataFrame([interval([_observation(o) for o in row], float(x)) for row, x in zip(obs, level)], columns=["lo", "hi"])

    def combine(value: pd.Series, n1: pd.Series, b1: pd.Series, n2: pd.Series, b2: pd.Series) -> float:
        return mean(sorted(zip(value, n1, b1, n2, b2)))

    class BoxCells:
        """Cells of a box (both corners in) of a grid, row-major."""

        def eval(self, lo: list, hi: list, shape: list) -> Iterator[tuple]:
            for at in np.ndindex(*[b - a + 1 for a, b in zip(lo, hi)]):
                cell = 0
                for x, a, n in zip(at, lo, shape):
                    cell = cell * n + a + x
                yield (int(cell),)

    class Grow:
        """Regions of one grid's cells: call it with a table argument of (cell_id, sm) in one partition, the grid's shape and the threshold.

        SELECT * FROM qc_grow(TABLE(cells) WITH SINGLE PARTITION, array(20, 16), 6.0D)
        """

        def __init__(self) -> None:
            self.values: dict[int, float] = {}
            self.shape, self.xi = (), 0.0

        def eval(self, row, shape: list, xi: float) -> None:
            self.values[row["cell_id"]] = row["sm"]
            self.shape, self.xi = tuple(shape), xi

        def terminate(self) -> Iterator[tuple]:
            if self.values:
                flat = np.array([self.values[c] for c in range(int(np.prod(self.shape)))])
                for cell, region in enumerate(components_array(flat, self.shape, neighbour_offsets(len(self.shape), 1.0), self.xi).tolist()):
                    yield cell, region

    spark.udtf.register("qc_grow", F.udtf(Grow, returnType="cell_id: long, region_id: long"))
    spark.udf.register("qc_laplace_sum_pdf", F.pandas_udf(sum_pdf, "double"))
    spark.udf.register("qc_posterior_mean", F.pandas_udf(posterior_mean, "double"))
    spark.udf.register("qc_posterior_interval", F.pandas_udf(posterior_interval, "lo double, hi double"))
    spark.udf.register("qc_combine", F.pandas_udf(combine, "double", F.PandasUDFType.GROUPED_AGG))
    spark.udtf.register("qc_box_cells", F.udtf(BoxCells, returnType="cell_id: long"))


__all__ = ["OBSERVATION", "register"]
