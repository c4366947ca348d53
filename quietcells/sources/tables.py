"""Reading input tables and the declared grids over them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..domain import Axis, Domain


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def csv(spark: SparkSession, path: str, schema: str) -> DataFrame:
    """Declared schema only: inference would read the data."""
    return spark.read.csv(path, schema=schema, header=True)


def json(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.json(path, schema=schema)


def _quarter(column: str) -> str:
    return f"(year({column}) - 1995) * 4 + quarter({column}) - 1"


#: Declared domains of the experiments' grids.
GRIDS = {
    "cont": Domain((Axis("day", "dayofmonth(ts) - 1", 30), Axis("value", "floor(value / 10)", 32))),
    "thirds": Domain((Axis("third", "floor((dayofmonth(ts) - 1) / 10)", 3), Axis("value", "floor(value / 40)", 3))),
    "real": Domain((Axis("length", "floor(n_chars / 500)", 20), Axis("word_length", "floor(2 * n_chars / size(split(text, ' ')))", 16))),
    "real2": Domain((Axis("e1", "floor((CAST(embedding[0] AS DOUBLE) + 0.4) / 0.05)", 16), Axis("e2", "floor((CAST(embedding[1] AS DOUBLE) + 0.4) / 0.05)", 16))),
    "flat": Domain((Axis("ordered", _quarter("o_orderdate"), 27), Axis("shipped", _quarter("l_shipdate"), 28))),
    "cube3": Domain((Axis("quantity", "floor((l_quantity - 1) / 5)", 10), Axis("discount", "round(l_discount * 100)", 11), Axis("tax", "round(l_tax * 100)", 9))),
}
GRIDS["rand"] = GRIDS["cont"]
TABLES = {"cont": "events", "rand": "events", "thirds": "events", "real": "documents", "real2": "embeddings", "cube3": "lineitem"}


def records(spark: SparkSession, sf_dir: str, grid: str) -> DataFrame:
    """The records behind a grid."""
    if grid == "flat":
        orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_orderdate")
        items = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_shipdate")
        return items.join(orders, items["l_orderkey"] == orders["o_orderkey"])
    return table(spark, sf_dir, TABLES[grid])


def shuffled(cells: DataFrame, domain: Domain) -> DataFrame:
    """The same counts at cells whose ids are reordered by digest, so that neighbours are not alike."""
    ranked = cells.select("n", F.row_number().over(_by_digest()).cast("long").alias("r"))
    return ranked.select((F.col("r") - 1).alias("cell_id"), *domain.coordinates(F.col("r") - 1), "n")


def _by_digest():
    from pyspark.sql import Window

    # A grid's cells are a small, public number of rows.
    return Window.orderBy(F.md5(F.col("cell_id").cast("string")), "cell_id")


def grid_cells(spark: SparkSession, sf_dir: str, grid: str) -> DataFrame:
    """Exact cells of a grid (curator's side)."""
    from ..operators.cells import exact_cells

    found = exact_cells(records(spark, sf_dir, grid), GRIDS[grid])
    return shuffled(found, GRIDS[grid]) if grid == "rand" else found
