"""Counts per cell of a domain, dense or sparse."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..domain import Domain
from ..functions.noise import laplace, uniform


def exact_cells(df: DataFrame, domain: Domain) -> DataFrame:
    """cell_id, coordinates and n of every cell.  One scan; at most (tasks x cells) partial counts are shuffled."""
    counts = domain.encode(df).groupBy("cell_id").agg(F.count("*").alias("n"))
    return domain.frame(df.sparkSession).join(counts, "cell_id", "left").withColumn("n", F.coalesce("n", F.lit(0).cast("long")))


def sparse_release(df: DataFrame, domain: Domain, alpha: float, threshold: float, replay_seed: int | None = None) -> DataFrame:
    """cell_id and y of the cells whose noisy count exceeds ``threshold``, without visiting the empty cells.

    The number of empty cells over the threshold is drawn from its binomial law, their ids
    uniformly and their counts from the noise's tail: the same distribution as a dense release that is cut afterwards.
    Without ``replay_seed`` all of it follows a secret of 128 bits from the system's secure source, which is forgotten.
    """
    import secrets

    seed = str(secrets.randbits(128) if replay_seed is None else replay_seed)
    if threshold < 0:
        raise ValueError("the threshold must not be negative")
    spark = df.sparkSession
    scale = 1 / alpha
    full = domain.encode(df).groupBy("cell_id").agg(F.count("*").alias("n"))
    seen = full.withColumn("y", F.col("n") + laplace(F.lit(seed), "cells", F.col("cell_id"), scale)).select("cell_id", "n", "y")
    empty = domain.size - full.count()
    chance = 0.5 * np.exp(-threshold / scale)
    drawn = int(np.random.default_rng(int(seed)).binomial(empty, chance)) if empty else 0
    # The first ``drawn`` distinct empty ids of one sequence of uniform ids: however long the sequence must be, they are a uniform sample without repeats.
    length = max(4 * drawn + 64, 2 * drawn * domain.size // max(1, empty))
    while True:
        pool = spark.range(length).select("id", F.floor(uniform(F.lit(seed), "ids", F.col("id")) * domain.size).cast("long").alias("cell_id"))
        found = pool.groupBy("cell_id").agg(F.min("id").alias("id")).join(full.select("cell_id"), "cell_id", "left_anti")
        if not drawn or found.count() >= drawn:
            break
        length *= 2
    ids = found.orderBy("id").limit(drawn)
    tail = F.lit(float(threshold)) - scale * F.log(uniform(F.lit(seed), "tail", F.col("cell_id")))
    return seen.where(F.col("y") > threshold).select("cell_id", "y").unionByName(ids.select("cell_id", F.round(tail, 6).alias("y")))
