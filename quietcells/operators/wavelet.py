"""Haar-wavelet release over the cells in order: a static strategy that does not look at the data."""

from __future__ import annotations

from math import ceil, log2

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.noise import laplace


def release_wavelet(cells: DataFrame, size: int, alpha: float, seed: int = 42) -> DataFrame:
    """(cell_id, y): noisy coefficients put together again.

    A coefficient over 2**l cells weighs 2**l; with these weights one record changes the
    weighted coefficients by at most 1 + log2(cells), so that is the noise's scale times 1 / alpha, over the weight.
    """
    levels = max(1, ceil(log2(max(2, size))))
    lam = (1 + levels) / alpha
    half = [F.struct(F.lit(h).alias("level"), F.floor(F.col("cell_id") / 2**h).cast("long").alias("node"), F.when(F.floor(F.col("cell_id") / 2 ** (h - 1)) % 2 == 0, 1.0).otherwise(-1.0).alias("sign")) for h in range(1, levels + 1)]
    base = F.struct(F.lit(0).alias("level"), F.lit(0).cast("long").alias("node"), F.lit(1.0).alias("sign"))
    every = F.array(base, *half)
    spread = cells.select("cell_id", "n", F.explode(every).alias("s")).select("cell_id", "n", "s.*")
    width = F.when(F.col("level") == 0, float(2**levels)).otherwise(F.pow(F.lit(2.0), F.col("level")))
    sums = spread.groupBy("level", "node").agg(F.sum(F.col("n") * F.col("sign")).alias("total"))
    noisy = sums.select("level", "node", (F.col("total") / width + laplace(seed, "wavelet", F.concat_ws("-", "level", "node"), lam / width)).alias("c"))
    parts = spread.join(noisy, ["level", "node"])
    return parts.groupBy("cell_id").agg(F.sum(F.col("sign") * F.col("c")).alias("y"))
