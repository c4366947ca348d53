"""Shared plumbing: durable folders, materialised frames, skew-safe lookups."""

from __future__ import annotations

import sys
import tempfile
import types
import uuid
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A key is heavy when it owns more than 1/HEAVY of all rows, so there are fewer than HEAVY such keys.
HEAVY = 512
#: Heavy rows are spread over this many salts when they pass a shuffled join.
SALTS = 4096
#: Upper bound of one Arrow batch sent to a Python worker.
BATCH_BYTES = 4 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``; a new local one only where that is unset and Spark runs in one process."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="quietcells-"))
        root = spark.sparkContext.getCheckpointDir()
    return root.rstrip("/")


def work_path(spark: SparkSession, label: str) -> str:
    return f"{shared_dir(spark)}/quietcells-llm/{label}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, label: str, compression: str = "uncompressed") -> DataFrame:
    """Write once to the shared folder and read back: cuts lineage and survives lost executors.

    Frames without texts are narrow and stay uncompressed: Snappy's buffers lie outside the
    heap and pile up there over many small files.  Texts are written with ``compression="zstd"``.
    """
    spark = df.sparkSession
    path = work_path(spark, label)
    df.write.parquet(path, compression=compression)
    return spark.read.schema(df.schema).parquet(path)


def aliased(docs: DataFrame, **more: Column) -> tuple[DataFrame, list[Column]]:
    """``docs`` under column names that clash with nothing, with ``more`` columns; and the columns that give the old names back."""
    names = {c: f"__doc_{i}" for i, c in enumerate(docs.columns)}
    quoted = {c: "`" + c.replace("`", "``") + "`" for c in names}
    held = docs.select(*[F.col(quoted[c]).alias(a) for c, a in names.items()], *[m.alias(k) for k, m in more.items()])
    return held, [F.col(a).alias(c) for c, a in names.items()]


def small_batches(spark: SparkSession) -> None:
    """Bound Arrow batches by bytes, so that long texts do not multiply a batch's memory."""
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))


def lookup(rows: DataFrame, facts: DataFrame, key: Sequence[str], spread: Column, total: int | None = None) -> DataFrame:
    """Left-join ``facts`` (one row per key, with ``n_rows`` = its rows, materialised) onto ``rows``.

    Fewer than ``HEAVY`` keys can own over 1/HEAVY of the rows each: those facts are
    broadcast (a proven bound) and their rows are salted through the shuffled join that
    serves all other keys.  ``spread`` is any expression that differs between rows.
    Key columns must not be null.  ``total`` is the sum of ``n_rows`` where the caller knows it.
    """
    if total is None:
        total = facts.agg(F.sum("n_rows")).first()[0] or 0
    values = [c for c in facts.columns if c not in key and c != "n_rows"]
    held = F.struct(*[F.col(c) for c in values]) if values else F.lit(True)
    heavy = facts.where(F.col("n_rows") * HEAVY > total).select(*key, held.alias("__heavy"))
    light = facts.where(F.col("n_rows") * HEAVY <= total).select(*key, held.alias("__light"), F.lit(0).alias("__salt"))
    hit = rows.join(F.broadcast(heavy), list(key), "left")
    salted = hit.withColumn("__salt", F.when(F.col("__heavy").isNull(), 0).otherwise(1 + F.pmod(F.xxhash64(spread), F.lit(SALTS))).cast("int"))
    joined = salted.join(light, [*key, "__salt"], "left").withColumn("__fact", F.coalesce("__heavy", "__light"))
    return joined.select(*rows.columns, *[F.col("__fact")[c].alias(c) for c in values])


def worker_state() -> dict:
    """A dictionary that lives as long as the Python worker process: what one task has loaded or learned serves its later tasks."""
    return sys.modules.setdefault("_quietcells_llm_worker", types.ModuleType("_quietcells_llm_worker")).__dict__.setdefault("held", {})
