"""Observations of query parts: several noisy answers with the noise each carries."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..domain import Domain
from .adjacency import edges, neighbour_offsets


def _number(x: float | Column) -> Column:
    return x if isinstance(x, Column) else F.lit(float(x))


def observation(value: Column, n1: Column | int, b1: Column, n2: Column | int, b2: Column) -> Column:
    whole = lambda x: (x if isinstance(x, Column) else F.lit(x)).cast("int")
    return F.struct(value.cast("double").alias("value"), whole(n1).alias("n1"), b1.alias("b1"), whole(n2).alias("n2"), b2.alias("b2"))


def with_parts(parts: DataFrame, sums: DataFrame, alpha1: float | Column, alpha2: float | Column, by: tuple[str, ...] = ()) -> DataFrame:
    """Parts joined to their region's sums, with both observations: the cells' sum, and the region's count less the cells left out."""
    b1, b2 = 1 / _number(alpha1), 1 / _number(alpha2)
    held = parts.join(sums, [*by, "region_id"])
    held = held.withColumn("direct", F.col("sum_in")).withColumn("complement", F.col("y_p") - (F.col("sum_y") - F.col("sum_in"))).withColumn("n_sib", F.col("m") - F.col("n_in"))
    held = held.withColumn("o1", observation(F.col("direct"), F.col("n_in"), b1, 0, b2))
    return held.withColumn("o2", observation(F.col("complement"), F.col("n_sib"), b1, 1, b2))


def neighbour_observations(query_cells: DataFrame, cells: DataFrame, membership: DataFrame, domain: Domain, alpha1: float | Column, alpha2: float | Column, d: float = 1.0, metric: str = "l2", by: tuple[str, ...] = ()) -> DataFrame:
    """(by..., query_id, near): for queries of one cell, the counts of the connected cells of the same region, as one sorted array."""
    b1, b2 = 1 / _number(alpha1), 1 / _number(alpha2)
    single = query_cells.groupBy(*[c for c in by if c in query_cells.columns], "query_id").agg(F.count("*").alias("k"), F.first("cell_id").alias("cell_id")).where("k = 1").drop("k")
    keys = [c for c in by if c in query_cells.columns] + ["cell_id"]
    # Only the queried cells are joined to their neighbours.
    asked = single.join(cells.select(*by, "cell_id", *domain.coords), keys).join(membership, [*by, "cell_id"])
    linked = edges(asked, domain, neighbour_offsets(len(domain.axes), d, metric), (*by, "query_id", "region_id"))
    other = cells.select(*by, F.col("cell_id").alias("neighbour_id"), F.col("y").alias("near_y")).join(membership.select(*by, F.col("cell_id").alias("neighbour_id"), F.col("region_id").alias("near_region")), [*by, "neighbour_id"])
    same = linked.join(other, [*by, "neighbour_id"]).where("region_id = near_region")
    near = F.struct(F.col("neighbour_id"), observation(F.col("near_y"), 1, b1, 0, b2).alias("o"))
    return same.groupBy(*by, "query_id").agg(F.transform(F.sort_array(F.collect_list(near)), lambda x: x["o"]).alias("near"))


def observations(held: DataFrame, near: DataFrame | None = None, by: tuple[str, ...] = ()) -> DataFrame:
    """(by..., query_id, region_id, obs): every part's observations as one array."""
    both = held.withColumn("obs", F.array("o1", "o2"))
    if near is not None:
        both = both.join(near, [*by, "query_id"], "left").withColumn("obs", F.concat("obs", F.coalesce("near", F.array().cast(both.schema["obs"].dataType))))
    return both.select(*by, "query_id", "region_id", "obs")


def transform_matrix(query_cells: DataFrame, membership: DataFrame) -> DataFrame:
    """(query_id, obs_no, source, source_id, coefficient): which released numbers make up each of the two observations of one-region queries."""
    one = query_cells.join(membership, "cell_id")
    direct = one.select("query_id", F.lit(1).alias("obs_no"), F.lit("cell").alias("source"), F.col("cell_id").alias("source_id"), F.lit(1.0).alias("coefficient"))
    asked = one.select("query_id", "region_id").distinct()
    rest = asked.join(membership, "region_id").join(one.select("query_id", "cell_id"), ["query_id", "cell_id"], "left_anti")
    siblings = rest.select("query_id", F.lit(2).alias("obs_no"), F.lit("cell").alias("source"), F.col("cell_id").alias("source_id"), F.lit(-1.0).alias("coefficient"))
    whole = asked.select("query_id", F.lit(2).alias("obs_no"), F.lit("region").alias("source"), F.col("region_id").alias("source_id"), F.lit(1.0).alias("coefficient"))
    return direct.unionByName(siblings).unionByName(whole)


def noise_variance(n1: Column, b1: Column, n2: Column, b2: Column) -> Column:
    return 2 * (n1 * b1 * b1 + n2 * b2 * b2)
