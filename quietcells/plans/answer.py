"""Answers to queries from a release, by estimator."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .._store import settle
from ..domain import Domain
from ..functions.posterior import posterior_udf, shift_rows, shifted
from ..operators.lsq import correction
from ..operators.observe import neighbour_observations, observations, with_parts
from ..operators.queries import decompose, region_sums
from .release import Release

METHODS = ("post_nr", "post", "post_table", "ols", "wls", "cells", "regions")
#: Descriptors (sizes of a part and of the rest of its region) that one task makes shift rows for, and that are broadcast.
SHIFT_ROWS = 2_000


def answer(queries: DataFrame, release: Release, method: str = "post_nr", level: float | None = 0.95, **options) -> DataFrame:
    """(query_id, estimate, lo, hi, n_obs).  Intervals are for queries of one part; the others, and all without a level, have none."""
    s = release.settings
    return answer_frames(queries, release.cells, release.membership, release.regions, release.domain, s.alpha1, release.alpha2, method, s.d, s.metric, level=level, **options)


def answer_frames(queries: DataFrame, cells: DataFrame, membership: DataFrame, regions: DataFrame, domain: Domain, alpha1: float | Column, alpha2: float | Column, method: str, d: float = 1.0, metric: str = "l2", by: tuple[str, ...] = (), level: float | None = 0.95, **options) -> DataFrame:
    """The same from bare frames, for many runs at once (``by``; budgets may then be columns of the cells' runs)."""
    if method not in METHODS:
        raise ValueError(f"unknown method {method!r}")
    none = F.lit(None).cast("double")
    parts = decompose(queries, cells, membership, by)
    sums = region_sums(cells, membership, regions, by)
    if isinstance(alpha1, Column):  # budgets travel with the regions' sums
        sums = sums.join(F.broadcast(regions.select(*by, "alpha1", "alpha2").distinct()), list(by))
    held = with_parts(parts, sums, alpha1, alpha2, by)
    if method in ("ols", "wls", "cells", "regions"):
        share = {
            "ols": F.col("sum_in") + F.col("n_in") * correction(),
            "wls": F.col("sum_in") + F.col("n_in") * correction(alpha1, alpha2),
            "cells": F.col("sum_in"),
            "regions": F.col("n_in") * F.col("y_p") / F.col("m"),
        }[method]
        return held.groupBy(*by, "query_id").agg(F.sum(share).alias("estimate"), none.alias("lo"), none.alias("hi"), F.lit(1).alias("n_obs"))
    if method == "post_table":
        wanted = held.where("n_sib > 0").select("n_in", "n_sib").distinct()
        moves = settle(shift_rows(wanted, 1 / alpha1, 1 / alpha2), "shifts")
        # Descriptors are few as a rule; more of them are joined by a shuffle.
        both = held.join(F.broadcast(moves) if moves.limit(SHIFT_ROWS + 1).count() <= SHIFT_ROWS else moves, ["n_in", "n_sib"], "left")
        single = posterior_udf(level, **options)(F.array("o1", "o2"))["mean"]
        exact = both.where("n_sib = 0").select(*by, "query_id", single.alias("e"))
        rest = both.where("n_sib > 0").select(*by, "query_id", shifted(F.col("direct"), F.col("complement"), F.col("step"), F.col("shifts")).alias("e"))
        return exact.unionByName(rest).groupBy(*by, "query_id").agg(F.sum("e").alias("estimate"), none.alias("lo"), none.alias("hi"), F.lit(2).alias("n_obs"))
    near = None
    if method == "post_nr":
        # Scales are filled in below, from budgets that may differ between runs.
        near = neighbour_observations(queries, cells, membership, domain, 1.0, 1.0, d, metric, by)
        b1, b2 = (1 / (a if isinstance(a, Column) else F.lit(float(a))) for a in (alpha1, alpha2))
        held = held.join(near, [*by, "query_id"], "left")
        scaled = F.transform(F.coalesce("near", F.array().cast(near.schema["near"].dataType)), lambda o: F.struct(o["value"].alias("value"), o["n1"].alias("n1"), b1.alias("b1"), o["n2"].alias("n2"), b2.alias("b2")))
        obs = held.select(*by, "query_id", "region_id", F.concat(F.array("o1", "o2"), scaled).alias("obs"))
    else:
        obs = observations(held, None, by)
    found = obs.withColumn("p", posterior_udf(level, **options)("obs"))
    single = F.count("*") == 1
    return found.groupBy(*by, "query_id").agg(
        F.sum("p.mean").alias("estimate"),
        F.when(single, F.first("p.lo")).alias("lo"),
        F.when(single, F.first("p.hi")).alias("hi"),
        F.max(F.size("obs")).alias("n_obs"),
    )


def interactive_answers(truth: DataFrame, alpha: float, n_queries: int, seed: int = 42) -> DataFrame:
    """The interactive baseline: the budget is shared out over the queries, each of which costs a scan."""
    from ..functions.noise import laplace

    return truth.select("query_id", (F.col("truth") + laplace(seed, "interactive", F.col("query_id"), n_queries / alpha)).alias("estimate"))
