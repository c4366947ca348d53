"""Accuracy and cost measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def abs_error(estimate: Column | str = "estimate", truth: Column | str = "truth") -> Column:
    e, t = (F.col(c) if isinstance(c, str) else c for c in (estimate, truth))
    return F.abs(e - t)


def errors(answers: DataFrame, truth: DataFrame) -> DataFrame:
    """Answers with truth and absolute error."""
    return answers.join(truth, "query_id").withColumn("abs_error", abs_error())


def mean_abs_error(found: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    return found.groupBy(*by).agg(F.count("*").alias("n_queries"), F.avg("abs_error").alias("mean_abs_error"))


def mse(found: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    return found.groupBy(*by).agg(F.avg(F.col("abs_error") * F.col("abs_error")).alias("mse"))


def coverage(found: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """Share of truths inside their interval, and the mean width."""
    inside = F.col("truth").between(F.col("lo"), F.col("hi"))
    return found.where(F.col("lo").isNotNull()).groupBy(*by).agg(F.avg(inside.cast("double")).alias("coverage"), F.avg(F.col("hi") - F.col("lo")).alias("mean_width"))


def error_profile(found: DataFrame, floor: float = 1.0, by: tuple[str, ...] = ()) -> DataFrame:
    """Relative error with a floor, root mean square, median, 95th percentile and maximum."""
    e = F.col("abs_error")
    return found.groupBy(*by).agg(
        F.avg(e / F.greatest(F.abs(F.col("truth")), F.lit(floor))).alias("mean_relative"),
        F.sqrt(F.avg(e * e)).alias("rmse"),
        F.percentile("abs_error", 0.5).alias("p50"),
        F.percentile("abs_error", 0.95).alias("p95"),
        F.max("abs_error").alias("max"),
    )


def cost_report(make: Callable[[], DataFrame]) -> dict:
    """Seconds of a full run of a plan, its rows, and the exchanges in it."""
    began = time.time()
    df = make()
    rows = df.count()
    plan = df._jdf.queryExecution().executedPlan().toString()
    return {"seconds": time.time() - began, "rows": rows, "exchanges": plan.count("Exchange hashpartitioning"), "python": plan.count("ArrowEvalPython") + plan.count("InPandas")}
