"""Directions that the published experiments report, as means over queries and noise seeds on the stand-in grids."""

import pytest
from pyspark.sql import functions as F

from quietcells.plans import experiments as x

SF = "/root/testdata/sf0.01"
SEEDS = tuple(range(100, 106))


def table(df, *key):
    return {tuple(r[k] for k in key): r.mean_abs_error for r in df.collect()}


@pytest.mark.parametrize("grid", ["cont", "real"])
def test_neighbours_beat_consistency(spark, grid):
    got = table(x.sweep(spark, SF, grid, "xi", [1.0], ("post_nr", "ols", "wls"), SEEDS), "method")
    assert got[("post_nr",)] < 0.8 * min(got[("ols",)], got[("wls",)])


def test_smoothing_lowers_the_error_on_smooth_data(spark):
    got = table(x.sweep(spark, SF, "cont", "n_it", [0, 5], ("post_nr",), SEEDS), "param")
    assert got[(5.0,)] < got[(0.0,)]


def test_error_grows_with_the_range(spark):
    got = table(x.w5_range(spark, SF, "cont", (1, 4, 8)), "method", "param")
    for m in ("post_nr", "ols"):
        assert got[(m, 1.0)] < got[(m, 4.0)] < got[(m, 8.0)]


def test_geometric_tree_posterior_beats_plain_consistency(spark):
    got = {r.method: r.mean_abs_error for r in x.w67_tree(spark, SF, "geometric", seeds=SEEDS).collect()}
    assert got["post"] < got["consistency"] and got["post"] < got["direct"]


def test_noise_and_queries_are_shared_by_all_methods(spark):
    a = x.sweep(spark, SF, "cont", "xi", [1.0], ("cells",), seeds=(100,)).first().mean_abs_error
    b = x.sweep(spark, SF, "cont", "n_it", [3], ("cells",), seeds=(100,)).first().mean_abs_error
    assert a == b


def test_simulated_densities_are_close(spark):
    assert x.w8_pdf(spark).agg(F.max("total_variation")).first()[0] < 0.03
