"""Invariants, worked examples and exact baselines of the histogram engine."""

from decimal import Decimal

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from quietcells._skew import attach
from quietcells.budget import BudgetExceeded, BudgetLedger, split_budget
from quietcells.domain import Axis, Domain
from quietcells.functions import noisepdf as pdf
from quietcells.functions.noise import laplace, secure_laplace
from quietcells.functions.posterior import density, interval, mean, shift_table, shifted, trace
from quietcells.functions.sqlapi import register
from quietcells.interface import ProtectedTable, noisy
from quietcells.operators import lsq, queries, regions, smooth, tree
from quietcells.operators.adjacency import domain_edges
from quietcells.operators.cells import exact_cells, sparse_release
from quietcells.operators.metrics import cost_report
from quietcells.operators.wavelet import release_wavelet
from quietcells.plans.answer import METHODS, answer
from quietcells.plans.registry import TOY, build, q_regions_toy, toy_observations
from quietcells.plans.release import Release, Settings, adaptive_release, hierarchy, hierarchy_totals
from quietcells.sources.tables import GRIDS, grid_cells, table
from quietcells.streaming.windows import window_counts, windows_per_record


QUERIES, SQL = build()


def test_worked_example_regions(spark):
    got = {r.cell_id: r.region_id for r in q_regions_toy(spark, "").collect()}
    assert got == {0: 0, 1: 0, 3: 0, 2: 2, 6: 6, 4: 4, 5: 4, 7: 4, 8: 4}


def test_worked_example_connected_cells(spark):
    near = {r.neighbour_id for r in domain_edges(spark, TOY, 1.0).where("cell_id = 4").collect()}
    assert near == {1, 3, 5, 7}
    assert domain_edges(spark, TOY, 2**0.5).where("cell_id = 4").count() == 8


def test_worked_example_estimate():
    obs = toy_observations()
    assert [round(o[0], 4) for o in obs] == [25.6289, -52.9904]
    # Equal scales and a flat prior: the posterior mean is the least-squares answer.
    assert mean(obs) == pytest.approx(-5.81882, abs=1e-3)
    assert mean(obs) == pytest.approx(-5.9707, abs=0.2)
    assert trace(obs)[0] == pytest.approx(25.6289, abs=1e-3)
    lo, hi = interval(obs, 0.9)
    a, b = interval(obs, 0.9, "highest")
    assert lo < mean(obs) < hi and b - a <= hi - lo + 1e-6


@pytest.mark.parametrize("n", [1, 2, 3, 5, 8])
def test_iid_density(n):
    z = np.linspace(-400, 400, 80_001)
    p = np.exp(pdf.iid_logpdf(z, n, 10.0))
    assert np.trapezoid(p, z) == pytest.approx(1, abs=1e-6)
    assert np.trapezoid(p * z * z, z) == pytest.approx(2 * n * 100, rel=1e-4)
    assert p[40_000] * 10 == pytest.approx(pdf.gamma_ratio(n), rel=1e-9)


@pytest.mark.parametrize("s,b1,b2", [(1, 20 / 3, 20.0), (4, 20 / 3, 20.0), (8, 20.0, 20 / 3), (3, 20.0, 18.0)])
def test_mixed_density(s, b1, b2):
    z = np.linspace(-300, 300, 301)
    assert pdf.mixed_sum_pdf(z, s, b1, b2) == pytest.approx(np.exp(pdf.logpdf(z, s, b1, 1, b2)), abs=2e-6)


def test_simulated_density(spark):
    z, p = pdf.simulated_logpdf(3, 10.0, 1, 20.0, bins=80)
    assert pdf.pdf_distance(z, p, 3, 10.0, 1, 20.0)[1] < 0.03
    assert np.exp(pdf.normal_logpdf(np.zeros(1), 500, 1.0)) == pytest.approx(np.exp(pdf.logpdf(np.zeros(1), 500, 1.0)), rel=0.01)
    got = pdf.simulated_pdf(spark, 2, 10.0, draws=20_000, step=10.0).agg(F.sum("density")).first()[0]
    assert got * 10 == pytest.approx(1, abs=1e-9)


def test_prior_bounds():
    grid, p = density([(-30.0, 1, 5.0, 0, 1.0)], lo=0.0)
    assert grid.min() >= 0 and np.trapezoid(p, grid) == pytest.approx(1, abs=1e-6)


def test_shift_table_matches_posterior(spark):
    moves = shift_table(spark, [(2, 5)], 1 / 0.15, 1 / 0.05)
    for direct, complement in ((10.0, 50.0), (0.0, -20.0), (5.0, 5.0)):
        got = moves.select(shifted(F.lit(direct), F.lit(complement), F.col("step"), F.col("shifts"))).first()[0]
        assert got == pytest.approx(mean([(direct, 2, 1 / 0.15, 0, 1.0), (complement, 5, 1 / 0.15, 1, 20.0)]), abs=0.05)


def test_ledger():
    ledger = BudgetLedger("0.2")
    ledger.charge(0.15, "cells")
    with ledger.parallel():
        ledger.charge(0.05, "left")
        ledger.charge(0.02, "right")
    assert ledger.total() == Decimal("0.20") and ledger.remaining() == 0
    with pytest.raises(BudgetExceeded):
        ledger.charge("0.000001", "more")
    assert len(ledger.entries) == 3
    assert split_budget(0.2, 0.15) == (0.15, 0.05)
    with pytest.raises(BudgetExceeded):
        split_budget(0.2, 0.2)
    with pytest.raises(ValueError):
        BudgetLedger(0)


def test_noise_statistics(spark):
    z = [r[0] for r in spark.range(20_000).select(laplace(7, "t", F.col("id"), 10.0)).collect()]
    assert abs(np.mean(z)) < 0.5 and np.mean(np.abs(z)) == pytest.approx(10, rel=0.05)
    again = [r[0] for r in spark.range(20_000).repartition(7).select("id", laplace(7, "t", F.col("id"), 10.0)).orderBy("id").drop("id").collect()]
    assert z == again
    s = [r[0] for r in spark.range(2_000).select(secure_laplace(F.col("id"), 1.0, 0.5)).collect()]
    assert all(x * 2 == round(x * 2) for x in s)


def test_privacy_smoke(spark):
    """Counts that differ by one record: binned output frequencies differ by at most a factor exp(alpha), up to sampling error."""
    alpha, draws = 0.5, 40_000
    z = spark.range(draws).select(laplace(3, "p", F.col("id"), 1 / alpha).alias("z"))
    bins = {r.b: (r.a, r.c) for r in z.select(F.explode(F.array(F.struct(F.floor(F.col("z") + 10).alias("b"), F.lit(1).alias("a"), F.lit(0).alias("c")), F.struct(F.floor(F.col("z") + 11).alias("b"), F.lit(0).alias("a"), F.lit(1).alias("c")))).alias("s")).select("s.*").groupBy("b").agg(F.sum("a").alias("a"), F.sum("c").alias("c")).collect()}
    assert all(abs(np.log(a / c)) <= alpha + 0.2 for a, c in bins.values() if min(a, c) > 500)


def test_empty_cells_and_nulls(spark):
    domain = Domain((Axis.numeric("x", 0, 10, 3), Axis.labels("s", ["a", "b"])))
    rows = spark.createDataFrame([(5.0, "a"), (5.0, "a"), (99.0, "b"), (None, "a"), (1.0, "z"), (-4.0, None)], "x double, s string")
    got = {r.cell_id: r.n for r in exact_cells(rows, domain).collect()}
    assert got == {0: 2, 1: 0, 2: 0, 3: 0, 4: 0, 5: 1}
    assert exact_cells(rows.limit(0), domain).agg(F.sum("n")).first()[0] == 0


def test_sparse_release(spark, sf):
    got = sparse_release(table(spark, sf, "events"), GRIDS["cont"], 0.5, 6.0)
    assert got.where("y <= 6").count() == 0 and got.count() == got.select("cell_id").distinct().count()
    with pytest.raises(ValueError):
        sparse_release(table(spark, sf, "events"), GRIDS["cont"], 0.5, -1.0)


@pytest.mark.parametrize("full", [0, 990, 999])
def test_sparse_release_draws_all_noise_cells(spark, full):
    """As many empty cells come out as the binomial law drew, at any density."""
    domain = Domain((Axis.numeric("x", 0, 1, 1000),))
    rows = spark.range(full).selectExpr("cast(id as double) x")
    for seed in range(4):
        want = np.random.default_rng(seed).binomial(1000 - full, 0.5)
        got = sparse_release(rows, domain, 1.0, 0.0, seed).where(f"cell_id >= {full}")
        assert got.count() == got.select("cell_id").distinct().count() == want


@pytest.fixture(scope="module")
def release(spark, sf):
    return adaptive_release(ProtectedTable(table(spark, sf, "events"), BudgetLedger("0.2")), GRIDS["cont"], Settings(xi=2.0, n_it=1))


def test_release_is_a_partition(spark, sf, release):
    assert release.membership.count() == 960 == release.membership.select("cell_id").distinct().count()
    assert release.regions.agg(F.sum("m")).first()[0] == 960
    exact = grid_cells(spark, sf, "cont")
    counts = regions.region_counts(exact, release.membership)
    assert counts.agg(F.sum("n")).first()[0] == table(spark, sf, "events").count()


def test_release_round_trip_and_guard(spark, release, tmp_path):
    release.save(str(tmp_path / "r"))
    back = Release.load(spark, str(tmp_path / "r"))
    assert back.settings == release.settings and back.domain == release.domain
    assert back.cells.exceptAll(release.cells).count() == 0
    with pytest.raises(ValueError):
        Release(release.domain, release.settings, release.cells.withColumn("n", F.lit(1)), release.membership, release.regions)


def test_complements_do_not_reveal_counts(spark, sf):
    """Attack: the noise of a count and of its part must not cancel."""
    events = table(spark, sf, "events")
    gaps = set()
    for seed in (None, None, 42):
        t = ProtectedTable(events, BudgetLedger(1), seed)
        whole, part = t.noisy_count(0.1), t.where("value < 20").noisy_count(0.1)
        gaps.add(abs(whole.first()[0] - part.first()[0] - events.where("not (value < 20)").count()))
        assert whole.first()[0] == whole.first()[0]  # the number does not change when it is read again
    assert all(g > 1e-6 for g in gaps) and len(gaps) == 3


def test_counts_at_two_budgets_do_not_reveal_the_total(spark, sf):
    """Attack: two noises must not be one draw at two scales."""
    n = table(spark, sf, "events").count()
    for seed in (None, 42):
        t = ProtectedTable(table(spark, sf, "events"), BudgetLedger(1), seed)
        a, c = t.noisy_count(0.1).first()[0], t.noisy_count(0.2).first()[0]
        assert abs(2 * c - a - n) > 1e-6


def test_published_releases_share_no_noise(spark, sf, tmp_path):
    """Attack: neither the manifest nor a second release tells the noise of the first."""
    t = lambda: ProtectedTable(table(spark, sf, "events"), BudgetLedger("0.2"))
    made = [adaptive_release(t(), GRIDS["cont"], Settings(xi=2.0, n_it=1), str(tmp_path / f"r{k}")) for k in range(2)]
    assert "seed" not in spark.read.text(str(tmp_path / "r0" / "manifest")).first()[0]
    exact = {r.cell_id: r.n for r in grid_cells(spark, sf, "cont").collect()}
    noise = [{r.cell_id: r.y - exact[r.cell_id] for r in m.cells.collect()} for m in made]
    assert sum(abs(noise[0][c] - noise[1][c]) < 1e-9 for c in exact) < 5
    replayed = {r.cell_id: r.z for r in spark.range(960).select(F.col("id").alias("cell_id"), laplace(42, "cells", F.col("id"), 1 / 0.15).alias("z")).collect()}
    assert sum(abs(noise[0][c] - replayed[c]) < 1e-5 for c in exact) < 5
    assert np.mean(np.abs(list(noise[0].values()))) == pytest.approx(1 / 0.15, rel=0.2)


def test_exact_cells_are_deleted(spark, sf, tmp_path):
    from pathlib import Path

    from quietcells._store import shared_dir

    ledger = BudgetLedger("0.2")
    adaptive_release(ProtectedTable(table(spark, sf, "events"), ledger), GRIDS["cont"], Settings(xi=2.0, n_it=1))
    root = Path(shared_dir(spark).removeprefix("file:")) / "quietcells"
    assert not list(root.glob("curator-*"))
    with pytest.raises(BudgetExceeded):
        adaptive_release(ProtectedTable(table(spark, sf, "events"), ledger), GRIDS["cont"])
    assert not list(root.glob("curator-*"))


def test_hierarchy(spark, sf):
    """Cubes of several levels share the cell budget, cover the same records and fit together."""
    ledger = BudgetLedger("0.2")
    made, cubes = hierarchy(ProtectedTable(table(spark, sf, "events"), ledger), GRIDS["cont"], [(5, 4), (30, 32)], Settings(xi=2.0))
    assert ledger.remaining() < Decimal("1e-9") and len(ledger.entries) == 4
    got = {r.level: (r.k, r.m) for r in cubes.groupBy("level").agg(F.count("*").alias("k"), F.sum("m").alias("m")).collect()}
    assert got == {0: (960, 960), 1: (48, 960), 2: (1, 960)}
    n = table(spark, sf, "events").count()
    assert hierarchy_totals(made, cubes, (30, 32), 2).first().x == pytest.approx(n, abs=400)


def test_large_regions_are_spread_over_tasks(spark):
    """One region of all cells, and facts of heavy keys beside light ones."""
    rows = spark.range(3000).select(F.col("id").alias("v"), F.when(F.col("id") < 2900, 0).otherwise(F.col("id")).alias("k"))
    facts = rows.groupBy("k").agg(F.count("*").alias("n_rows"), F.max("v").alias("top")).where("k <> 2950")
    got = {r.v: r.top for r in attach(rows, facts, ["k"], "top", F.col("v")).collect()}
    assert len(got) == 3000 and got[5] == 2899 and got[2901] == 2901 and got[2950] is None


def test_second_release_is_refused(spark, sf):
    ledger = BudgetLedger("0.2")
    t = ProtectedTable(table(spark, sf, "events"), ledger)
    t.noisy_count(0.1)
    with pytest.raises(BudgetExceeded):
        adaptive_release(t, GRIDS["cont"])
    assert not hasattr(t, "df")


def test_methods_agree_where_they_must(spark, release):
    asked = queries.predicate_query(spark, release.domain, ["day between 3 and 9 and c1 < 4", "value = 0"])
    got = {m: {r.query_id: r.estimate for r in answer(asked, release, m).collect()} for m in METHODS}
    assert all(set(v) == {0, 1} for v in got.values())
    assert got["post"][0] == pytest.approx(got["post_table"][0], abs=0.5)
    # With equal budgets and one part, posterior and least squares are the same.
    equal = Release(release.domain, Settings(alpha=0.2, alpha1=0.1), release.cells, release.membership.withColumn("region_id", F.lit(0).cast("long")), release.regions.limit(1).select(F.lit(0).cast("long").alias("region_id"), F.lit(960).cast("long").alias("m"), F.lit(1000.0).alias("y")))
    a, b = (answer(queries.cell_query(spark, [5]), equal, m).first().estimate for m in ("post", "ols"))
    assert a == pytest.approx(b, abs=0.02)


def test_components_agree(spark):
    rng = np.random.default_rng(3)
    domain = Domain((Axis("a", "a", 12), Axis("b", "b", 9)))
    values = rng.integers(0, 6, 108).astype(float)
    sm = spark.createDataFrame([(i, float(v)) for i, v in enumerate(values)], "cell_id long, sm double").select("cell_id", *domain.coordinates(F.col("cell_id")), "sm")
    a = {r.cell_id: r.region_id for r in regions.grow_regions(sm, domain, xi=2).collect()}
    b = {r.cell_id: r.region_id for r in regions.grow_regions(sm, domain, xi=2, local=False).collect()}
    assert a == b and all(a[r] == r for r in set(a.values()))
    for rule in regions.RULES:
        got = regions.grow_regions(sm, domain, xi=2, rule=rule)
        assert got.count() == 108
    assert regions.cluster_density(sm, domain, min_mass=12).count() == 108


def test_smoothing(spark):
    domain = Domain((Axis("a", "a", 8), Axis("b", "b", 7)))
    cells = spark.range(56).select(F.col("id").alias("cell_id"), *domain.coordinates(F.col("id")), F.lit(3.0).alias("y"))
    for got in (smooth.smooth_gaussian(cells, domain, n_it=2), smooth.smooth_gaussian(cells, domain, n_it=2, edge="reflect"), smooth.smooth_median(cells, domain), smooth.smooth_curvature(cells, domain)):
        assert got.where("abs(sm - 3) > 1e-9").count() == 0 and got.count() == 56
    bump = cells.withColumn("y", F.when(F.col("cell_id") == 24, 56.0).otherwise(0.0))
    a = {r.cell_id: r.sm for r in smooth.smooth_gaussian(bump, domain, n_it=2, edge="reflect").collect()}
    b = {r.cell_id: r.sm for r in smooth.smooth_gaussian(bump, domain, n_it=2, edge="reflect", fused=True).collect()}
    assert a == pytest.approx(b) and sum(a.values()) == pytest.approx(56)
    line = Domain((Axis("a", "a", 56),))
    one = cells.select("cell_id", F.col("cell_id").cast("int").alias("c0"), "y")
    assert smooth.smooth_gaussian(one, line, n_it=1).where("abs(sm - 3) > 1e-9").count() == 0


def test_least_squares(spark):
    cells = spark.createDataFrame([(0, 3.0), (1, 5.0), (2, 1.0)], "cell_id long, y double")
    members = spark.createDataFrame([(0, 0), (1, 0), (2, 2)], "cell_id long, region_id long")
    regs = spark.createDataFrame([(0, 2, 11.0), (2, 1, 4.0)], "region_id long, m long, y double")
    closed = {r.cell_id: r.x for r in lsq.consistent_cells(cells, members, queries.region_sums(cells, members, regs)).collect()}
    solved = {r.cell_id: r.x for r in lsq.least_squares(lsq.strategy_matrix(members), lsq.strategy_answers(cells, regs)).collect()}
    a = np.array([[1, 0, 0], [0, 1, 0], [0, 0, 1], [1, 1, 0], [0, 0, 1]], float)
    best = np.linalg.lstsq(a, np.array([3, 5, 1, 11, 4.0]), rcond=None)[0]
    assert [closed[i] for i in range(3)] == pytest.approx(best) and [solved[i] for i in range(3)] == pytest.approx(best)


@pytest.mark.parametrize("k,split", [(2, "geometric"), (3, "equal")])
def test_tree(spark, k, split):
    cells = spark.createDataFrame([(i, (i * 7) % 11) for i in range(13)], "cell_id long, n long")
    levels = tree.levels_for(13, k)
    budgets = tree.level_budgets(0.5, levels, split)
    assert sum(budgets) == pytest.approx(0.5 if split == "equal" else 0.5 * (1 - 2.0**-levels))
    made = tree.release_tree(cells, k, levels, 0.5, split).cache()
    rows, size = made.collect(), k ** (levels - 1)
    for scales in (None, [1 / a for a in budgets]):
        got = {(r.height, r.node_id): r.x for r in tree.tree_consistency(made, k, levels, scales).collect()}
        a, y = np.zeros((len(rows), size)), np.array([r.y for r in rows])
        for i, r in enumerate(rows):
            a[i, r.node_id * k ** (r.height - 1) : (r.node_id + 1) * k ** (r.height - 1)] = 1
        w = np.array([1 / (scales or [1] * levels)[r.height - 1] for r in rows])
        best = np.linalg.lstsq(a * w[:, None], y * w, rcond=None)[0]
        assert [got[(1, i)] for i in range(size)] == pytest.approx(best)
    spans = [(0, 0, 12), (1, 3, 3), (2, 1, 11), (3, 0, size - 1)]
    cover = tree.range_cover(spark.createDataFrame(spans, "query_id long, lo long, hi long"), k, levels)
    for q, lo, hi in spans:
        held = sorted(i for r in cover.where(F.col("query_id") == q).collect() for i in range(r.node_id * k ** (r.height - 1), (r.node_id + 1) * k ** (r.height - 1)))
        assert held == list(range(lo, hi + 1))
    plain = {len(r.obs) for r in tree.node_observations(cover, made, k, levels, deep=False).collect()}
    assert plain <= {2, 3}
    for r in tree.node_observations(cover, made, k, levels).collect():
        assert len(r.obs) == r.height + (r.height < levels)


def test_wavelet_without_noise(spark):
    cells = spark.createDataFrame([(i, i * i % 7) for i in range(16)], "cell_id long, n long")
    got = {r.cell_id: r.y for r in release_wavelet(cells, 16, 1e9).collect()}
    assert all(got[i] == pytest.approx(i * i % 7, abs=1e-3) for i in range(16))


def test_queries(spark, release):
    boxes = queries.random_boxes(spark, release.domain, 20)
    cells = queries.box_query(boxes, release.domain)
    sizes = {r.query_id: (r.hi0 - r.lo0 + 1) * (r.hi1 - r.lo1 + 1) for r in boxes.collect()}
    assert {r.query_id: r["count"] for r in cells.groupBy("query_id").count().collect()} == sizes
    inside = queries.inside_regions(cells, release.membership).join(release.membership, "cell_id")
    assert inside.groupBy("query_id").agg(F.countDistinct("region_id").alias("k")).where("k > 1").count() == 0
    assert queries.random_regions(release.membership, 10).select("query_id").distinct().count() == 10
    vector = queries.random_regions(release.membership, 10, keep=0.5)
    assert 0 < vector.count() < queries.random_regions(release.membership, 10).count()


def test_sql_surface(spark):
    register(spark)
    assert spark.sql("SELECT qc_laplace('5', 'cells', 10D, 42)").first()[0] == spark.range(5, 6).select(laplace(42, "cells", F.col("id"), 10.0)).first()[0]
    obs = toy_observations()
    rows = spark.createDataFrame([(1, *o) for o in obs], "q int, value double, n1 int, b1 double, n2 int, b2 double")
    rows.createOrReplaceTempView("obs_rows")
    got = spark.sql("SELECT q, qc_combine(value, n1, b1, n2, b2) AS e FROM obs_rows GROUP BY q").first().e
    assert got == pytest.approx(mean(obs), abs=1e-6)
    assert spark.sql("SELECT qc_posterior_mean(collect_list(struct(value, n1, b1, n2, b2))) FROM obs_rows").first()[0] == pytest.approx(mean(obs), abs=1e-6)
    assert [r[0] for r in spark.sql("SELECT * FROM qc_box_cells(array(1, 1), array(2, 1), array(3, 3))").collect()] == [4, 7]
    assert spark.sql("SELECT qc_laplace_sum_pdf(0D, 2D, 10D)").first()[0] == pytest.approx(0.025)
    q_regions_toy(spark, "")  # the same grid, grown by the SQL function
    spark.createDataFrame([(i, float(n)) for i, n in enumerate((10, 21, 37, 20, 0, 0, 53, 0, 0))], "cell_id long, sm double").createOrReplaceTempView("toy")
    grown = {r.cell_id: r.region_id for r in spark.sql("SELECT * FROM qc_grow(TABLE(toy) WITH SINGLE PARTITION, array(3, 3), 12.0D)").collect()}
    assert grown == {0: 0, 1: 0, 3: 0, 2: 2, 6: 6, 4: 4, 5: 4, 7: 4, 8: 4}


def test_noise_on_a_public_grid(spark, sf):
    t = ProtectedTable(table(spark, sf, "events"), BudgetLedger(1), grid=0.25)
    values = [t.noisy_count(0.1).first()[0], *(r.y for r in t.partition(GRIDS["cont"]).noisy_count(0.1).collect())]
    assert all(v * 4 == round(v * 4) for v in values) and any(v != round(v) for v in values)


def test_repeated_events_of_a_stream_count_once(spark, sf, tmp_path):
    events = table(spark, sf, "events").where("event_id < 200")
    events.union(events).coalesce(1).write.parquet(str(tmp_path / "in"))
    source = spark.readStream.schema(events.schema).parquet(str(tmp_path / "in"))
    out = window_counts(source, GRIDS["cont"], "ts", 86_400, 40 * 86_400, unique="event_id")
    run = out.writeStream.outputMode("append").format("memory").queryName("once").trigger(availableNow=True).start()
    run.awaitTermination()
    late = {(r.start, r.cell_id): r.n for r in spark.table("once").collect()}
    want = {(r.start, r.cell_id): r.n for r in window_counts(events, GRIDS["cont"], "ts", 86_400, 3_600).collect()}
    assert all(want[k] == n for k, n in late.items())
    both = window_counts(events.union(events), GRIDS["cont"], "ts", 86_400, 3_600, unique="event_id")
    assert {(r.start, r.cell_id): r.n for r in both.collect()} == want


def test_stream_windows_beyond_the_declared_days(spark, tmp_path):
    """The 31st has no cell but its window closes, a time half a second before midnight is the next day's, and a null value is in the last band."""
    times = ["2024-01-30 12:00:00", "2024-01-30 23:59:59.4", "2024-01-30 23:59:59.5", "2024-01-31 08:00:00", "2024-02-01 10:00:00", "2024-02-03 00:59:59.9"]
    made = spark.createDataFrame([(i, t, None if i == 0 else 5.0) for i, t in enumerate(times)], "event_id long, ts string, value double").withColumn("ts", F.col("ts").cast("timestamp_ntz"))
    made.coalesce(1).write.parquet(str(tmp_path / "events.parquet"))
    got = {(r.start_s, r.cell_id): r.y for r in QUERIES["stream_windows"](spark, str(tmp_path)).collect()}
    c = duckdb.connect()
    c.sql(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet/*.parquet'")
    assert len(got) == 3 * 960
    assert got == {(s, i): y for s, i, y in c.sql(SQL["stream_windows"]).fetchall()}


MOVED = "edges_d1 edges_d2root ex_ols ex_posterior ex_regions ledger_total op_recursive pdf_iid pdf_mixed pdf_sim".split()


@pytest.mark.parametrize("name", MOVED)
def test_query_reads_the_events(spark, sf, tmp_path, name):
    """Spark scans the table, and fewer events give another result that still agrees with the SQL."""
    few = table(spark, sf, "events").where("event_id < 400")
    few.coalesce(1).write.parquet(str(tmp_path / "events.parquet"))
    c, got = duckdb.connect(), []
    for path, files in ((sf, "events.parquet"), (str(tmp_path), "events.parquet/*.parquet")):
        c.sql(f"CREATE OR REPLACE VIEW events AS SELECT * FROM '{path}/{files}'")
        found = QUERIES[name](spark, path)
        assert any("events.parquet" in f for f in found.inputFiles())
        want = c.sql(SQL[name])
        assert sorted(found.columns) == sorted(want.columns)
        got.append(sorted(tuple(map(float, r)) for r in found.select(want.columns).collect()))
        assert got[-1] == sorted(tuple(map(float, r)) for r in want.fetchall())
    assert got[0] != got[1] or name == "ex_regions"


def test_stream_rules(spark, sf):
    assert windows_per_record(3600, None) == 1 and windows_per_record(3600, 1200) == 3
    with pytest.raises(ValueError):
        window_counts(table(spark, sf, "events"), GRIDS["cont"], "ts", 3600, 60, kind="session")


def test_cost_report(spark):
    got = cost_report(lambda: spark.range(10).groupBy((F.col("id") % 2).alias("k")).count())
    assert got["rows"] == 2 and got["seconds"] > 0


def test_noisy_counts_keep_every_cell(spark, sf):
    assert noisy(grid_cells(spark, sf, "real"), 0.15, 42, "cells").count() == 320
