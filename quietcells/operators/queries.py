"""Queries over cells in long form (query_id, cell_id, w), and their parts by region."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..domain import Domain
from ..functions.noise import uniform


def cell_query(spark: SparkSession, cells: list[int]) -> DataFrame:
    return spark.createDataFrame([(i, c, 1.0) for i, c in enumerate(cells)], "query_id long, cell_id long, w double")


def region_query(membership: DataFrame, regions: list[int] | None = None) -> DataFrame:
    """One query per region (all of them by default), numbered by the region's id."""
    rows = membership if regions is None else membership.where(F.col("region_id").isin(regions))
    return rows.select(F.col("region_id").alias("query_id"), "cell_id", F.lit(1.0).alias("w"))


def box_query(boxes: DataFrame, domain: Domain) -> DataFrame:
    """Cells of boxes (query_id, lo0, hi0, lo1, hi1, ...; both ends in)."""
    out = boxes
    for i, c in enumerate(domain.coords):
        out = out.withColumn(c, F.explode(F.sequence(F.col(f"lo{i}"), F.col(f"hi{i}"))))
    return out.select("query_id", domain.cell_id().alias("cell_id"), F.lit(1.0).alias("w"))


def predicate_query(spark: SparkSession, domain: Domain, predicates: list[str]) -> DataFrame:
    """Cells that satisfy SQL predicates over the coordinates c0, c1, ... or the axes' names."""
    cells = domain.frame(spark).withColumns({a.name: F.col(c) for a, c in zip(domain.axes, domain.coords)})
    out = None
    for i, p in enumerate(predicates):
        part = cells.where(p).select(F.lit(i).cast("long").alias("query_id"), "cell_id", F.lit(1.0).alias("w"))
        out = part if out is None else out.unionByName(part)
    return out


def _whole(seed: int, what: str, i: Column, size: int | Column) -> Column:
    return F.floor(uniform(seed, f"q|{what}", i) * size).cast("int")


def random_cells(spark: SparkSession, domain: Domain, n: int = 100, seed: int = 42) -> DataFrame:
    q = spark.range(n).withColumnRenamed("id", "query_id")
    return q.select("query_id", _whole(seed, "cell", F.col("query_id"), domain.size).cast("long").alias("cell_id"), F.lit(1.0).alias("w"))


def random_boxes(spark: SparkSession, domain: Domain, n: int = 100, seed: int = 42) -> DataFrame:
    """Boxes between two random corners."""
    q = spark.range(n).withColumnRenamed("id", "query_id")
    for i, size in enumerate(domain.shape):
        a, b = (_whole(seed, f"box{i}{e}", F.col("query_id"), size) for e in "ab")
        q = q.withColumn(f"lo{i}", F.least(a, b)).withColumn(f"hi{i}", F.greatest(a, b))
    return q


def sized_boxes(spark: SparkSession, domain: Domain, sides: list[int], n: int = 100, seed: int = 42) -> DataFrame:
    """For every side, ``n`` boxes of that side (cut at an axis' size) at random places; ``side`` is a column and query_id = 1000 * side + i."""
    q = spark.range(n).select(F.col("id").alias("i")).crossJoin(spark.createDataFrame([(s,) for s in sides], "side int"))
    for k, size in enumerate(domain.shape):
        wide = F.least(F.col("side"), F.lit(size))
        q = q.withColumn(f"lo{k}", F.floor(uniform(seed, f"q|range{k}", F.col("i")) * (F.lit(size) - wide + 1)).cast("int"))
        q = q.withColumn(f"hi{k}", F.col(f"lo{k}") + wide - 1)
    return q.withColumn("query_id", F.col("side").cast("long") * 1000 + F.col("i"))


def inside_regions(query_cells: DataFrame, membership: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """Cuts every query to the region of its smallest cell: random queries within one region."""
    held = query_cells.join(membership, "cell_id")
    first = held.groupBy(*by, "query_id").agg(F.min_by("region_id", "cell_id").alias("region_id"))
    return held.join(first, [*by, "query_id", "region_id"]).select(*by, "query_id", "cell_id", "w")


def random_regions(membership: DataFrame, n: int = 100, seed: int = 42, keep: float = 1.0, by: tuple[str, ...] = ()) -> DataFrame:
    """``n`` random regions (of every run); with ``keep`` < 1 a random boolean vector over the region's cells."""
    spark = membership.sparkSession
    ids = membership.select(*by, "region_id").distinct()
    ranked = ids.select(*by, "region_id", F.md5(F.concat(F.lit(f"{seed}|"), F.col("region_id").cast("string"))).alias("h"))
    # A query takes the region whose digest follows its own most closely on the circle of digests.  The n queries, a stated
    # number, are broadcast to the regions, and each task keeps one candidate for each query.
    q = spark.range(n).select(F.col("id").alias("query_id"), F.md5(F.concat(F.lit(f"{seed}|q|"), F.col("id").cast("string"))).alias("t"))
    near = ranked.crossJoin(F.broadcast(q)).groupBy(*by, "query_id").agg(F.coalesce(F.min_by("region_id", F.when(F.col("h") >= F.col("t"), F.col("h"))), F.min_by("region_id", "h")).alias("region_id"))
    out = membership.join(near, [*by, "region_id"])
    chance = uniform(seed, "q|vector", F.concat_ws("-", "query_id", "cell_id"))
    return out.where(chance < keep).select(*by, "query_id", "cell_id", F.lit(1.0).alias("w"))


def true_answers(query_cells: DataFrame, cells: DataFrame) -> DataFrame:
    """(query_id, truth) from exact cells, for measuring."""
    return query_cells.join(cells.select("cell_id", "n"), "cell_id").groupBy("query_id").agg(F.sum(F.col("w") * F.col("n")).alias("truth"))


def region_sums(cells: DataFrame, membership: DataFrame, regions: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """(by..., region_id, m, y_p, sum_y): a region's size, its own noisy count and the sum of its cells' noisy counts."""
    sums = membership.join(cells.select(*by, "cell_id", "y"), [*by, "cell_id"]).groupBy(*by, "region_id").agg(F.sum("y").alias("sum_y"))
    return regions.select(*by, "region_id", "m", F.col("y").alias("y_p")).join(sums, [*by, "region_id"])


def decompose(query_cells: DataFrame, cells: DataFrame, membership: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """(by..., query_id, region_id, n_in, sum_in, w2_in): a query's cells in each region, and their noisy sum.

    Queries without run columns are asked of every run.  Partial sums are formed before the shuffle by query and region.
    """
    keys = [c for c in by if c in query_cells.columns] + ["cell_id"]
    held = query_cells.join(cells.select(*by, "cell_id", "y"), keys).join(membership, [*by, "cell_id"])
    return held.groupBy(*by, "query_id", "region_id").agg(F.count("*").alias("n_in"), F.sum(F.col("w") * F.col("y")).alias("sum_in"), F.sum(F.col("w") * F.col("w")).alias("w2_in"))
