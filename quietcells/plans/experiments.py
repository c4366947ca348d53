"""Experiment workloads: parameter sweeps over many noise draws, run side by side in one plan.

A run is one setting with one noise seed.  All methods of a run see the same noise and the
same queries; noise of different budgets is the same draw at another scale.
"""

from __future__ import annotations

from collections.abc import Sequence
from itertools import product

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .._store import settle
from ..domain import Domain
from ..functions.noise import laplace
from ..operators.queries import box_query, inside_regions, random_boxes, random_cells, random_regions, sized_boxes, true_answers
from ..operators.regions import grow_regions, region_counts
from ..operators.smooth import smooth_gaussian
from ..operators.tree import level_budgets, levels_for, node_observations, range_cover, release_tree, tree_consistency
from ..functions.posterior import posterior_udf
from ..sources.tables import GRIDS, grid_cells
from .answer import answer_frames
from .oracles import OFFSET

#: The published threshold of 6 leaves one region on the grids of sf0.01; 1 leaves 40 to 150.
DEFAULTS = {"alpha1": 0.15, "alpha2": 0.05, "n_it": 5, "xi": 1.0}
SEEDS = tuple(range(100, 120))
ALPHA1 = (0.02, 0.05, 0.08, 0.1, 0.12, 0.15, 0.18)
XI = (0.25, 0.5, 1.0, 2.0, 4.0, 6.0, 12.0)
N_IT = tuple(range(11))


def runs_frame(spark: SparkSession, param: str, values: Sequence[float], seeds: Sequence[int], fixed: dict | None = None) -> DataFrame:
    """(run, seed, param, alpha1, alpha2, n_it, xi) for every value and seed; sweeping alpha1 keeps the total."""
    rows = []
    for n, (v, seed) in enumerate(product(values, seeds)):
        s = DEFAULTS | (fixed or {})
        if param in s:
            s = s | {param: v}
        if param == "alpha1":
            s["alpha2"] = round(0.2 - v, 12)
        rows.append((n, seed, float(v), float(s["alpha1"]), float(s["alpha2"]), int(s["n_it"]), float(s["xi"])))
    return spark.createDataFrame(rows, "run int, seed int, param double, alpha1 double, alpha2 double, n_it int, xi double")


def release_runs(exact: DataFrame, domain: Domain, runs: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Cells, membership and regions of every run, with a run column."""
    known = F.broadcast(runs)  # one row per run, listed by the caller
    cells = exact.crossJoin(known).withColumn("y", F.col("n") + laplace(F.col("seed"), "cells", F.col("cell_id"), 1 / F.col("alpha1")))
    cells = settle(cells.select("run", "cell_id", *domain.coords, "y"), "run-cells")
    members = None
    passes = [r[0] for r in runs.select("n_it").distinct().orderBy("n_it").collect()]
    sm, done = cells.select("run", "cell_id", *domain.coords, F.col("y")), 0
    for n in passes:
        sm = smooth_gaussian(sm, domain, n_it=n - done, by=("run",))
        some = sm.join(F.broadcast(runs.where(F.col("n_it") == n).select("run", "xi")), "run")
        part = grow_regions(some, domain, xi_column="xi", by=("run",))
        members = part if members is None else members.unionByName(part)
        if n != passes[-1]:
            sm = settle(sm.withColumnRenamed("sm", "y"), f"run-sm{n}")
        done = n
    membership = settle(members, "run-members")
    counts = region_counts(exact.crossJoin(F.broadcast(runs.select("run"))), membership, by=("run",)).join(known, "run")
    regions = counts.withColumn("y", F.col("n") + laplace(F.col("seed"), "regions", F.col("region_id"), 1 / F.col("alpha2")))
    return cells, membership, settle(regions.select("run", "region_id", "m", "y", "alpha1", "alpha2"), "run-regions")


def measure(queries: DataFrame, truth: DataFrame, exact_domain: Domain, frames: tuple[DataFrame, DataFrame, DataFrame], runs: DataFrame, methods: Sequence[str], group: DataFrame | None = None) -> DataFrame:
    """(method, param, mean_abs_error, standard_error, n_answers): averaged over queries and seeds; ``group`` maps queries to a parameter of their own.

    The standard error is that of the mean over runs, each run being one draw of the noise.
    """
    cells, membership, regions = frames
    out = None
    for method in methods:
        got = answer_frames(queries, cells, membership, regions, exact_domain, F.col("alpha1"), F.col("alpha2"), method, by=("run",), level=None).join(truth, "query_id").join(F.broadcast(runs.select("run", "param")), "run")
        if group is not None:
            got = got.drop("param").join(group, "query_id")
        part = averaged(got, ("param",)).withColumn("method", F.lit(method))
        out = part if out is None else out.unionByName(part)
    return out


def averaged(got: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """Mean absolute error over all answers, its standard error over runs, and the number of answers."""
    each = got.groupBy(*by, "run").agg(F.avg(F.abs(F.col("estimate") - F.col("truth"))).alias("e"), F.count("*").alias("n"))
    total = each.groupBy(*by).agg((F.sum(F.col("e") * F.col("n")) / F.sum("n")).alias("m"), (F.stddev_samp("e") / F.sqrt(F.count("*"))).alias("s"), F.sum("n").alias("n_answers"))
    return total.select(*by, (F.round(F.col("m") + OFFSET, 4) + 0.0).alias("mean_abs_error"), F.round(F.coalesce("s", F.lit(0.0)), 4).alias("standard_error"), "n_answers")


def sweep(spark: SparkSession, sf_dir: str, grid: str, param: str, values: Sequence[float], methods: Sequence[str] = ("post_nr", "post", "ols", "wls", "cells"), seeds: Sequence[int] = SEEDS, n_queries: int = 100, fixed: dict | None = None) -> DataFrame:
    """Mean absolute error of random cell queries by parameter value and method."""
    domain = GRIDS[grid]
    exact = settle(grid_cells(spark, sf_dir, grid), "exact")
    runs = runs_frame(spark, param, values, seeds, fixed)
    queries = random_cells(spark, domain, n_queries)
    return measure(queries, true_answers(queries, exact), domain, release_runs(exact, domain, runs), runs, methods).withColumn("grid", F.lit(grid))


def w1_alpha(spark: SparkSession, sf_dir: str, grid: str) -> DataFrame:
    """How the budget's split moves the error."""
    return sweep(spark, sf_dir, grid, "alpha1", ALPHA1)


def w2_nit(spark: SparkSession, sf_dir: str, grid: str) -> DataFrame:
    """How the number of smoothing passes moves the error."""
    return sweep(spark, sf_dir, grid, "n_it", N_IT, ("post_nr", "ols"))


def w3_xi(spark: SparkSession, sf_dir: str, grid: str) -> DataFrame:
    """How the growth threshold moves the error."""
    return sweep(spark, sf_dir, grid, "xi", XI)


def w4_estimators(spark: SparkSession, sf_dir: str, grid: str) -> DataFrame:
    """Estimators by kind of query, 100 random ones of each: cells, regions, vectors and boxes in a region, boxes across regions."""
    domain = GRIDS[grid]
    exact = settle(grid_cells(spark, sf_dir, grid), "exact")
    runs = runs_frame(spark, "xi", [DEFAULTS["xi"]], SEEDS)
    frames = release_runs(exact, domain, runs)
    methods = ("post_nr", "post", "ols", "wls", "cells", "regions")
    cells = random_cells(spark, domain)
    boxes = box_query(random_boxes(spark, domain), domain)
    out = measure(cells, true_answers(cells, exact), domain, frames, runs, methods).withColumn("kind", F.lit("cell"))
    out = out.unionByName(measure(boxes, true_answers(boxes, exact), domain, frames, runs, methods).withColumn("kind", F.lit("box_across")))
    # Regions differ between runs, so these queries belong to one run each.
    members = frames[1]
    inside = {
        "region": random_regions(members, 100, by=("run",)),
        "vector": random_regions(members, 100, keep=0.5, by=("run",)),
        "box_in": inside_regions(boxes, members, by=("run",)),
    }
    for kind, asked in inside.items():
        asked = settle(asked, kind)
        truth = asked.join(exact.select("cell_id", "n"), "cell_id").groupBy("run", "query_id").agg(F.sum("n").alias("truth"))
        for method in ("post", "ols", "wls", "cells"):
            got = answer_frames(asked, *frames, domain, F.col("alpha1"), F.col("alpha2"), method, by=("run",), level=None).join(truth, ["run", "query_id"])
            out = out.unionByName(averaged(got).select(F.lit(method).alias("method"), F.lit(DEFAULTS["xi"]).alias("param"), "mean_abs_error", "standard_error", "n_answers", F.lit(kind).alias("kind")))
    return out.withColumn("grid", F.lit(grid))


def w5_range(spark: SparkSession, sf_dir: str, grid: str, sides: Sequence[int] = (1, 2, 4, 6, 8, 12), methods: Sequence[str] = ("post_nr", "ols", "wls", "cells"), seeds: Sequence[int] = SEEDS) -> DataFrame:
    """How the size of a range moves the error."""
    domain = GRIDS[grid]
    exact = settle(grid_cells(spark, sf_dir, grid), "exact")
    runs = runs_frame(spark, "xi", [DEFAULTS["xi"]], seeds)
    boxes = settle(sized_boxes(spark, domain, list(sides), 100), "sized")
    queries = settle(box_query(boxes, domain), "sized-cells")
    group = boxes.select("query_id", F.col("side").cast("double").alias("param"))
    return measure(queries, true_answers(queries, exact), domain, release_runs(exact, domain, runs), runs, methods, group).withColumn("grid", F.lit(grid))


def random_ranges(spark: SparkSession, size: int, n: int = 100, seed: int = 42) -> DataFrame:
    from ..functions.noise import uniform

    q = spark.range(n).withColumnRenamed("id", "query_id")
    a, b = (F.floor(uniform(seed, f"q|line{e}", F.col("query_id")) * size).cast("long") for e in "ab")
    return q.select("query_id", F.least(a, b).alias("lo"), F.greatest(a, b).alias("hi"))


def w67_tree(spark: SparkSession, sf_dir: str, split: str, grid: str = "cont", k: int = 2, alpha: float = 0.2, seeds: Sequence[int] = SEEDS, height_from: str = "leaf", methods: Sequence[str] = ()) -> DataFrame:
    """Posterior against consistency on a K-ary tree, for ranges of cells in order; seeds are runs of one plan."""
    domain = GRIDS[grid]
    exact = settle(grid_cells(spark, sf_dir, grid), "exact")
    levels = levels_for(domain.size, k)
    ranges = random_ranges(spark, domain.size)
    cover = settle(range_cover(ranges, k, levels), "cover")
    asked = ranges.select("query_id", F.explode(F.sequence("lo", "hi")).alias("cell_id"), F.lit(1.0).alias("w"))
    truth = settle(true_answers(asked, exact), "truth")
    runs = spark.createDataFrame([(n, s) for n, s in enumerate(seeds)], "run int, seed int")
    tree = settle(release_tree(exact, k, levels, alpha, split, F.col("seed"), height_from, runs), "tree")
    by = ("run",)
    obs = node_observations(cover, tree, k, levels, by=by).withColumn("p", posterior_udf(None)("obs"))
    found = {
        "post": obs.groupBy("run", "query_id").agg(F.sum("p.mean").alias("estimate")),
        "direct": cover.join(tree, ["height", "node_id"]).groupBy("run", "query_id").agg(F.sum("y").alias("estimate")),
    }
    for name, scales in (("consistency", None), ("consistency_weighted", [1 / a for a in level_budgets(alpha, levels, split, height_from)])):
        fitted = tree_consistency(tree, k, levels, scales, by=by)
        found[name] = cover.join(fitted, ["height", "node_id"]).groupBy("run", "query_id").agg(F.sum("x").alias("estimate"))
    out = None
    found = {name: frame for name, frame in found.items() if not methods or name in methods}
    for name, frame in found.items():
        part = averaged(frame.join(truth, "query_id")).withColumn("method", F.lit(name))
        out = part if out is None else out.unionByName(part)
    total = sum(level_budgets(alpha, levels, split))
    return out.withColumn("split", F.lit(split)).withColumn("grid", F.lit(grid)).withColumn("k", F.lit(k)).withColumn("total_budget", F.lit(round(total, 9)))


def w8_pdf(spark: SparkSession, draws: int = 50_000, alpha1: float = 0.15) -> DataFrame:
    """Simulated against exact densities: largest difference and total variation for sums of 1 to 8 noises."""
    import numpy as np

    from ..functions.noisepdf import logpdf, simulated_pdf

    rows, b = [], 1 / alpha1
    for n in range(1, 9):
        got = simulated_pdf(spark, n, b, draws=draws, step=b / 2).collect()  # a histogram: a few hundred bins
        z, p = np.array([r["z"] for r in got]), np.array([r["density"] for r in got])
        inside = np.linspace(-b / 4, b / 4, 21)
        exact = np.array([np.exp(logpdf(x + inside, n, b)).mean() for x in z])
        rows.append((n, round(float(np.abs(p - exact).max()), 6), round(float(np.abs(p - exact).sum() * b / 4), 6)))
    return spark.createDataFrame(rows, "n int, max_difference double, total_variation double")


def w9_3d(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three attributes."""
    return sweep(spark, sf_dir, "cube3", "xi", [1.0], ("post_nr", "post", "ols", "wls", "cells"))


def w10_ablation(spark: SparkSession, sf_dir: str, grid: str = "cont") -> DataFrame:
    """Without smoothing, without regions, without neighbours."""
    full = sweep(spark, sf_dir, grid, "n_it", [0, 5], ("post_nr", "post", "cells"))
    name = F.when(F.col("method") == "cells", "no_regions").when(F.col("method") == "post", "no_neighbours").otherwise("full")
    return full.withColumn("variant", F.concat(name, F.when(F.col("param") == 0, "_unsmoothed").otherwise("")))
