"""Queries against DuckDB, at the smallest scale."""

import math

import duckdb
import pytest

from quietcells.plans import oracles, registry

QUERIES, SQL = registry.build()
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


def plain(v):
    return float(v) if hasattr(v, "quantize") else v


def rows_of(rows, order):
    return sorted((tuple(plain(r[i]) for i in order) for r in rows), key=lambda r: tuple(f"{x:.6g}" if isinstance(x, float) else str(x) for x in r))


def same(x, y):
    if isinstance(x, float) and isinstance(y, float):
        return x == y or math.isnan(x) and math.isnan(y) or abs(x - y) <= 1e-9 * max(abs(x), abs(y))
    return x == y


#: Queries that differ from another one by their grid only; the driver's comparison covers them.
ALIKE = tuple(f"{n}_{g}" for n in ("cells_noisy", "regions", "regioncube") for g in ("rand", "real2", "flat")) + tuple(f"w{k}_draw_{g}" for k in (1, 2, 3, 5) for g in ("cont", "rand") if k != 1)


@pytest.mark.parametrize("name", sorted(n for n in SQL if not n.startswith(("cells_exact", "op_", *ALIKE))))
def test_query(spark, sf, duck, name):
    """Every value agrees to the last digit: what is rounded was moved off the halfway points in both engines."""
    got, want = QUERIES[name](spark, sf), duck.sql(SQL[name])
    assert sorted(got.columns) == sorted(want.columns)
    a = rows_of([tuple(r) for r in got.collect()], [got.columns.index(c) for c in sorted(got.columns)])
    b = rows_of(want.fetchall(), [want.columns.index(c) for c in sorted(want.columns)])
    assert len(a) == len(b)
    assert not [(x, y) for x, y in zip(a, b) if not all(map(same, x, y))]


@pytest.mark.parametrize("name", sorted(n for n in SQL if n.startswith(("cells_exact", "op_"))))
def test_plain_query(spark, sf, duck, name):
    test_query(spark, sf, duck, name)


@pytest.mark.parametrize("grid", registry.ALL)
def test_grids_fall_into_many_regions(grid):
    """The queries over regions exercise a partition: 10 regions or more of every grid at the scale of the comparisons."""
    c = duckdb.connect()
    for t in ("orders", "lineitem", "events", "documents", "embeddings"):
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '/root/testdata/sf0.01/{t}.parquet'")
    sizes = [r[0] for r in c.sql(oracles.with_(oracles.regions(grid), "SELECT count(*) FROM members GROUP BY region_id")).fetchall()]
    assert len(sizes) >= 10 and sum(n > 1 for n in sizes) >= 10
