"""Growing regions of similar smoothed density.

With the symmetric rule (neighbours whose smoothed counts differ by less than xi belong
together) regions are the connected components of a graph: they do not depend on any
order.  Small grids are solved in one task per run, large ones by distributed label
passing with pointer jumping.  The other rules depend on the order of seeds, which is by
cell id, and run in one task per run.
"""

from __future__ import annotations

from collections import deque
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .._skew import attach
from .._store import settle
from ..domain import Domain
from .adjacency import edges, neighbour_offsets

#: Cells per run up to which one task grows the regions, with the same labels as the distributed way.
LOCAL_CELLS = 1_000_000


def _neighbours(domain_shape: tuple[int, ...], offsets: list[tuple[int, ...]]) -> Callable[[int], list[int]]:
    strides = [int(np.prod(domain_shape[i + 1 :])) for i in range(len(domain_shape))]

    def of(cell: int) -> list[int]:
        at = [cell // s % n for s, n in zip(strides, domain_shape)]
        out = []
        for o in offsets:
            if all(0 <= a + x < n for a, x, n in zip(at, o, domain_shape)):
                out.append(cell + sum(x * s for x, s in zip(o, strides)))
        return out

    return of


def components_array(values: np.ndarray, shape: tuple[int, ...], offsets: list[tuple[int, ...]], xi: float) -> np.ndarray:
    """Smallest cell of each cell's region under the symmetric rule: labels are lowered along links, then by pointer jumping, until nothing moves."""
    grid = values.reshape(shape)
    half = [o for o in offsets if o > tuple(-x for x in o)]
    ids = np.arange(values.size).reshape(shape)
    links = []
    for o in half:
        here = tuple(slice(max(0, -x), n - max(0, x)) for x, n in zip(o, shape))
        there = tuple(slice(max(0, x), n - max(0, -x)) for x, n in zip(o, shape))
        near = np.abs(grid[here] - grid[there]) < xi
        links.append((ids[here][near], ids[there][near]))
    a = np.concatenate([x for x, _ in links]) if links else np.empty(0, np.int64)
    b = np.concatenate([x for _, x in links]) if links else np.empty(0, np.int64)
    label = np.arange(values.size)
    while len(a):
        low = np.minimum(label[a], label[b])
        np.minimum.at(label, label[a], low)
        np.minimum.at(label, label[b], low)
        while True:
            jumped = label[label]
            if (jumped == label).all():
                break
            label = jumped
        open_ = label[a] != label[b]
        a, b = a[open_], b[open_]
    return label


def _grow_in_order(values: np.ndarray, neighbours: Callable[[int], list[int]], joins: Callable) -> np.ndarray:
    """Breadth-first growth from seeds in id order; ``joins(state, from, to)`` decides and keeps what a region remembers."""
    label = np.full(values.size, -1)
    for seed in range(values.size):
        if label[seed] >= 0:
            continue
        label[seed] = seed
        state = {"seed": values[seed], "sum": values[seed], "n": 1}
        todo = deque([seed])
        while todo:
            cell = todo.popleft()
            for near in neighbours(cell):
                if label[near] < 0 and joins(state, values[cell], values[near]):
                    label[near] = seed
                    state["sum"] += values[near]
                    state["n"] += 1
                    todo.append(near)
    return label


RULES = {
    "signed_seeded": lambda xi: lambda s, here, there: there - here < xi,
    "seed_relative": lambda xi: lambda s, here, there: abs(there - s["seed"]) < xi,
    "mean_relative": lambda xi: lambda s, here, there: abs(there - s["sum"] / s["n"]) < xi,
}


def grow_regions(sm: DataFrame, domain: Domain, d: float = 1.0, xi: float = 6.0, rule: str = "absolute", metric: str = "l2", by: tuple[str, ...] = (), local: bool | None = None, xi_column: str | None = None) -> DataFrame:
    """(by..., cell_id, region_id), region_id being the region's smallest cell.

    ``sm`` has the smoothed counts in ``sm``; ``xi_column`` gives each run its own threshold.
    """
    offsets = neighbour_offsets(len(domain.axes), d, metric)
    if rule != "absolute" and rule not in RULES:
        raise ValueError(f"unknown rule {rule!r}")
    local = domain.size <= LOCAL_CELLS if local is None else local
    threshold = F.col(xi_column) if xi_column else F.lit(float(xi))
    rows = sm.select(*by, "cell_id", *domain.coords, F.round("sm", 9).alias("sm"), threshold.cast("double").alias("xi"))
    if rule == "absolute" and not local:
        return _distributed(rows, domain, offsets, by)
    shape, size = domain.shape, domain.size

    def grow(run: pd.DataFrame) -> pd.DataFrame:
        run = run.sort_values("cell_id")
        if len(run) != size:
            raise ValueError("a run does not hold every cell once")
        values, threshold = run["sm"].to_numpy(), float(run["xi"].iloc[0])
        if rule == "absolute":
            label = components_array(values, shape, offsets, threshold)
        else:
            label = _grow_in_order(values, _neighbours(shape, offsets), RULES[rule](threshold))
        return run[[*by, "cell_id"]].assign(region_id=label)

    kinds = ", ".join([f"{c} {rows.schema[c].dataType.simpleString()}" for c in by] + ["cell_id long", "region_id long"])
    return rows.groupBy(*by).applyInPandas(grow, kinds)


def _distributed(rows: DataFrame, domain: Domain, offsets: list[tuple[int, ...]], by: tuple[str, ...], max_rounds: int = 64) -> DataFrame:
    """Labels are lowered to the smallest neighbour's, then to the label's label; each round is durable."""
    pairs = edges(rows, domain, offsets, (*by, "sm", "xi"))
    other = rows.select(*by, F.col("cell_id").alias("neighbour_id"), F.col("sm").alias("sm2"))
    near = pairs.join(other, [*by, "neighbour_id"]).where(F.abs(F.col("sm") - F.col("sm2")) < F.col("xi")).select(*by, "cell_id", "neighbour_id")
    near = settle(near, "links")
    labels = rows.select(*by, "cell_id", F.col("cell_id").alias("region_id"))
    for n in range(max_rounds):
        seen = near.join(labels.select(*by, F.col("cell_id").alias("neighbour_id"), "region_id"), [*by, "neighbour_id"])
        least = seen.groupBy(*by, "cell_id").agg(F.min("region_id").alias("low"))
        lowered = settle(labels.join(least, [*by, "cell_id"], "left").withColumn("low", F.least("region_id", "low")), f"lowered-{n}")
        # A cell's root takes the lowest label that any of its cells has seen, and every cell then its label's label.
        root = lowered.groupBy(*by, F.col("region_id").alias("at")).agg(F.min("low").alias("root_low"))
        size = lowered.groupBy(*by, "low").agg(F.count("*").alias("n_rows"))
        facts = root.withColumnRenamed("at", "low").join(size, [*by, "low"])
        # A large region's cells share their label: they are spread over the tasks of the join.
        found = attach(lowered, settle(facts, f"roots-{n}"), [*by, "low"], "root_low", F.col("cell_id"))
        hooked = found.select(*by, "cell_id", F.least("low", F.coalesce("root_low", "low")).alias("region_id"), F.col("region_id").alias("was"))
        new = settle(hooked, f"labels-{n}")
        moved = new.where(F.col("region_id") != F.col("was")).limit(1).count()
        labels = new.drop("was")
        if not moved:
            return labels
    raise RuntimeError(f"regions did not settle in {max_rounds} rounds")


def cluster_density(sm: DataFrame, domain: Domain, eps: float = 1.0, min_mass: float = 50.0, metric: str = "l2") -> DataFrame:
    """Density clustering: cells whose neighbourhood holds ``min_mass`` are cores, connected cores form clusters, other cells join the smallest
    neighbouring cluster; all that is left is one more region, so that the regions cover the domain."""
    offsets = neighbour_offsets(len(domain.axes), eps, metric)
    shape, size = domain.shape, domain.size

    def grow(run: pd.DataFrame) -> pd.DataFrame:
        run = run.sort_values("cell_id")
        values, near = run["sm"].to_numpy(), _neighbours(shape, offsets)
        around = [near(c) for c in range(size)]
        core = np.array([values[c] + sum(values[n] for n in around[c]) >= min_mass for c in range(size)])
        label = np.full(size, -1)
        for seed in np.flatnonzero(core):
            if label[seed] >= 0:
                continue
            label[seed], todo = seed, [seed]
            while todo:
                for n in around[todo.pop()]:
                    if core[n] and label[n] < 0:
                        label[n] = seed
                        todo.append(n)
        for c in np.flatnonzero(~core):
            label[c] = min((label[n] for n in around[c] if core[n]), default=-1)
        rest = np.flatnonzero(label < 0)
        if len(rest):
            label[rest] = rest[0]
        least = {}
        for c, x in enumerate(label):
            least.setdefault(x, c)
        return pd.DataFrame({"cell_id": run["cell_id"], "region_id": [least[x] for x in label]})

    rows = sm.select("cell_id", F.round("sm", 9).alias("sm"))
    return rows.groupBy().applyInPandas(grow, "cell_id long, region_id long")


def region_counts(cells: DataFrame, membership: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """(by..., region_id, m, n): cells and exact count of every region, re-aggregated from exact cells without a second scan of the records."""
    return membership.join(cells.select(*by, "cell_id", "n"), [*by, "cell_id"]).groupBy(*by, "region_id").agg(F.count("*").alias("m"), F.sum("n").alias("n"))
