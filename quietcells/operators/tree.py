"""Hierarchical K-ary releases: trees of counts over the cells in order, their consistency and their posterior.

Levels count from the leaves: height 1 holds single cells, height L the root.  The frame
is (height, node_id, y, b): a node of height h covers K**(h - 1) cells from node_id times that.
"""

from __future__ import annotations

from math import ceil, log

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .._store import settle
from ..functions.noise import laplace
from .observe import observation


def levels_for(cells: int, k: int = 2) -> int:
    """Levels of the smallest K-ary tree over so many cells."""
    return max(1, ceil(log(max(1, cells)) / log(k) - 1e-9)) + 1 if cells > 1 else 1


def level_budgets(alpha: float, levels: int, split: str = "equal", height_from: str = "leaf") -> list[float]:
    """Budgets by height 1..L: equal shares, or alpha * 2**(h - L - 1), which adds up to alpha * (1 - 2**-L)."""
    if split == "equal":
        return [alpha / levels] * levels
    if split != "geometric":
        raise ValueError(f"unknown split {split!r}")
    out = [alpha * 2.0 ** (h - levels - 1) for h in range(1, levels + 1)]
    return out if height_from == "leaf" else out[::-1]


def _widths(k: int, levels: int) -> Column:
    """Cells under a node, by height."""
    return F.get(F.array(*[F.lit(k ** (h - 1)).cast("long") for h in range(1, levels + 1)]), F.col("height") - 1)


def _heights(lo: int, hi: int) -> Column:
    return F.explode(F.sequence(F.lit(lo), F.lit(hi))) if hi >= lo else F.explode(F.array().cast("array<int>"))


def exact_tree(cells: DataFrame, k: int, levels: int) -> DataFrame:
    """(height, node_id, n) of every node; missing leaves are empty cells.  A cell is sent to its node on each level, and summed before the shuffle."""
    sent = cells.select("cell_id", "n", _heights(1, levels).alias("height"))
    counts = sent.groupBy("height", F.floor(F.col("cell_id") / _widths(k, levels)).cast("long").alias("node_id")).agg(F.sum("n").alias("n"))
    spark = cells.sparkSession
    sizes = spark.createDataFrame([(h, k ** (levels - h)) for h in range(1, levels + 1)], "height int, size long")
    nodes = sizes.select("height", F.explode(F.sequence(F.lit(0).cast("long"), F.col("size") - 1)).alias("node_id"))
    return nodes.join(counts, ["height", "node_id"], "left").select("height", "node_id", F.coalesce("n", F.lit(0).cast("long")).alias("n"))


def release_tree(cells: DataFrame, k: int, levels: int, alpha: float, split: str = "equal", seed: int | Column = 42, height_from: str = "leaf", runs: DataFrame | None = None) -> DataFrame:
    """(height, node_id, y, b) of every node; with ``runs`` (run, seed; one row for each listed run) of every run, under a run column."""
    budgets = level_budgets(alpha, levels, split, height_from)
    scale = F.get(F.array(*[F.lit(1 / a) for a in budgets]), F.col("height") - 1)
    held = exact_tree(cells, k, levels).withColumn("b", scale)
    held = held if runs is None else held.crossJoin(F.broadcast(runs))
    y = (F.col("n") + laplace(seed, "tree", F.concat_ws("-", "height", "node_id"), F.col("b"))).alias("y")
    return held.select(*([] if runs is None else ["run"]), "height", "node_id", y, "b")


def blend_weights(k: int, scales: list[float] | None, levels: int) -> list[float]:
    """By height, the weight of a node's own count against the sum of its children's estimates: inverse variances, all noises alike where no scales are given."""
    scales = scales or [1.0] * levels
    weights, below = [1.0], 2 * scales[0] ** 2
    for b in scales[1:]:
        own, children = 2 * b * b, k * below
        weights.append(children / (own + children))
        below = own * children / (own + children)
    return weights


def tree_consistency(tree: DataFrame, k: int, levels: int, scales: list[float] | None = None, by: tuple[str, ...] = ()) -> DataFrame:
    """(by..., height, node_id, x): the tree's least-squares fit.

    Bottom-up, a node's count is blended with the sum of its children's estimates; top-down,
    what a parent has over its children is shared out.  Both passes are linear with weights
    that depend on heights only, so each is one sum over descendants or ancestors: the number
    of shuffles does not grow with the levels.
    """
    weight = blend_weights(k, scales, levels)
    # Share of a node of height g in the estimate of its ancestor of height h.
    share = [[weight[g] * _product(1 - weight[j] for j in range(g + 1, h + 1)) if g <= h else 0.0 for g in range(levels)] for h in range(levels)]
    table = F.array(*[F.array(*[F.lit(float(x)) for x in row]) for row in share])
    up = tree.select(*by, "height", "node_id", "y", F.explode(F.sequence("height", F.lit(levels))).alias("to"))
    step = F.get(F.array(*[F.lit(k**d).cast("long") for d in range(levels)]), F.col("to") - F.col("height"))
    up = up.select(*by, F.col("to").alias("h"), F.floor(F.col("node_id") / step).cast("long").alias("v"), (F.get(F.get(table, F.col("to") - 1), F.col("height") - 1) * F.col("y")).alias("part"))
    z = settle(up.groupBy(*by, "h", "v").agg(F.sum("part").alias("z")).select(*by, F.col("h").alias("height"), F.col("v").alias("node_id"), "z"), "tree-z")
    below = z.groupBy(*by, (F.col("height") + 1).alias("height"), F.floor(F.col("node_id") / k).cast("long").alias("node_id")).agg(F.sum("z").alias("cz"))
    extra = z.join(below, [*by, "height", "node_id"]).select(*by, F.col("height").alias("ah"), F.col("node_id").alias("av"), ((F.col("z") - F.col("cz")) / k).alias("e"))
    # A node gets 1 / k**(d - 1) of what its ancestor d levels up has over.
    down = z.where(F.col("height") < levels).select(*by, "height", "node_id", F.explode(F.sequence(F.col("height") + 1, F.lit(levels))).alias("ah"))
    d = F.col("ah") - F.col("height")
    down = down.withColumn("av", F.floor(F.col("node_id") / F.get(F.array(*[F.lit(k**i).cast("long") for i in range(levels)]), d)).cast("long"))
    gain = down.join(extra, [*by, "ah", "av"]).groupBy(*by, "height", "node_id").agg(F.sum(F.col("e") / F.get(F.array(*[F.lit(float(k**i)) for i in range(levels)]), F.col("ah") - F.col("height") - 1)).alias("gain"))
    return z.join(gain, [*by, "height", "node_id"], "left").select(*by, "height", "node_id", (F.col("z") + F.coalesce("gain", F.lit(0.0))).alias("x"))


def _product(values) -> float:
    out = 1.0
    for v in values:
        out *= v
    return out


def range_cover(ranges: DataFrame, k: int, levels: int) -> DataFrame:
    """(query_id, height, node_id): the largest nodes inside each range (query_id, lo, hi; both ends in)."""
    at = ranges.select("query_id", "lo", "hi", _heights(1, levels).alias("height")).withColumn("w", _widths(k, levels))
    first, last = (lambda w: F.ceil(F.col("lo") / w)), (lambda w: F.floor((F.col("hi") + 1) / w) - 1)
    root = F.col("height") == levels
    at = at.select(
        "query_id", "height", first(F.col("w")).cast("long").alias("a"), last(F.col("w")).cast("long").alias("z"),
        F.when(root, 1).otherwise(first(F.col("w") * k) * k).cast("long").alias("pa"), F.when(root, 0).otherwise((last(F.col("w") * k) + 1) * k - 1).cast("long").alias("pz"),
    )
    # Nodes inside the range whose parents are not: those left and right of what whole parents cover.
    inner = F.col("pa") <= F.col("pz")
    span = lambda a, z: F.struct(a.cast("long").alias("a"), z.cast("long").alias("z"))
    spans = F.when(inner, F.array(span(F.col("a"), F.least(F.col("z"), F.col("pa") - 1)), span(F.greatest(F.col("a"), F.col("pz") + 1), F.col("z")))).otherwise(F.array(span(F.col("a"), F.col("z"))))
    some = at.select("query_id", "height", F.explode(spans).alias("s")).where("s.a <= s.z")
    return some.select("query_id", "height", F.explode(F.sequence("s.a", "s.z")).alias("node_id"))


def node_observations(cover: DataFrame, tree: DataFrame, k: int, levels: int, deep: bool = True, by: tuple[str, ...] = ()) -> DataFrame:
    """(by..., query_id, height, node_id, obs): a node's own count, the sums of its descendants on each level below (``deep``) or of its children only, and its parent less its siblings."""
    nodes = tree.select(*by, "height", "node_id", "y", "b")
    lowest = F.greatest(F.lit(1), F.col("height") + 1)
    reach = nodes.where(F.col("height") < levels).select(*by, "height", "node_id", "y", "b", F.explode(F.sequence(lowest, F.lit(levels) if deep else lowest)).alias("to"))
    step = F.get(F.array(*[F.lit(k**d).cast("long") for d in range(levels)]), F.col("to") - F.col("height"))
    sums = reach.groupBy(*by, "to", F.floor(F.col("node_id") / step).cast("long").alias("over"), "height").agg(F.sum("y").alias("total"), F.first("b").alias("b"), F.count("*").alias("n"))
    one = F.lit(1.0)
    seen = F.struct((-F.col("height")).alias("order"), observation(F.col("total"), F.col("n"), F.col("b"), 0, one).alias("o"))
    below = sums.groupBy(*by, F.col("to").alias("height"), F.col("over").alias("node_id")).agg(F.transform(F.sort_array(F.collect_list(seen)), lambda x: x["o"]).alias("below"), F.max_by("total", "height").alias("child_y"))
    own = cover.join(nodes, ["height", "node_id"]).join(below, [*by, "height", "node_id"], "left")
    parent = nodes.select(*by, (F.col("height") - 1).alias("height"), F.col("node_id").alias("parent"), F.col("y").alias("parent_y"), F.col("b").alias("parent_b"))
    family = below.select(*by, (F.col("height") - 1).alias("height"), F.col("node_id").alias("parent"), F.col("child_y").alias("family_y"))
    held = own.withColumn("parent", F.floor(F.col("node_id") / k).cast("long")).join(parent, [*by, "height", "parent"], "left").join(family, [*by, "height", "parent"], "left")
    first = F.array(observation(F.col("y"), 1, F.col("b"), 0, one))
    above = F.when(F.col("parent_y").isNotNull(), F.array(observation(F.col("parent_y") - (F.col("family_y") - F.col("y")), k - 1, F.col("b"), 1, F.col("parent_b"))))
    empty = F.array().cast(own.schema["below"].dataType)
    return held.select(*by, "query_id", "height", "node_id", F.concat(first, F.coalesce("below", empty), F.coalesce(above, empty)).alias("obs"))
