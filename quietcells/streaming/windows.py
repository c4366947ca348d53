"""Releases over a stream: noisy cells of every closed time window.

Tumbling windows are disjoint in records, so all of them together cost one charge.  With
sliding windows a record lies in several, which is what they cost.  Session windows have
bounds that depend on the records and are refused.  Late records are dropped, never
released again.
"""

from __future__ import annotations

from math import ceil

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .._store import scratch
from ..budget import BudgetLedger
from ..domain import Domain
from ..functions.noise import laplace, secure_laplace


def windows_per_record(length_s: int, slide_s: int | None) -> int:
    return 1 if slide_s is None else ceil(length_s / slide_s)


def window_counts(events: DataFrame, domain: Domain, time: str, length_s: int, delay_s: int, slide_s: int | None = None, kind: str = "time", unique: str | None = None, lead_ms: int = 0) -> DataFrame:
    """(start, cell_id, n) of a stream or a table; a stream emits a window once the watermark has passed its end.

    Records outside the domain count under a null cell: their windows close like any other.
    ``unique`` names a key whose repeats, at most the watermark's delay apart in a stream, count once.
    Records up to ``lead_ms`` before a window fall into it: 500 for times to the nearest second.
    """
    if kind != "time":
        raise ValueError("only windows with declared bounds can be released")
    # Windows lie ``lead_ms`` earlier, and so does the watermark: a window closes when it would without a lead.
    stamped = events.withColumn("__time", F.col(time).cast("timestamp")).withWatermark("__time", f"{delay_s * 1000 + lead_ms} milliseconds")
    if unique:
        stamped = stamped.dropDuplicatesWithinWatermark([unique]) if events.isStreaming else stamped.dropDuplicates([unique])
    bands = stamped.select("__time", *[a.column().alias(c) for a, c in zip(domain.axes, domain.coords)])
    inside = F.lit(True)
    for a, c in zip(domain.axes, domain.coords):
        inside = inside & (F.col(c).isNotNull() if a.outside == "clamp" else F.col(c).between(0, a.size - 1))
    step = slide_s or length_s
    slot = F.window("__time", f"{length_s} seconds", f"{step} seconds", f"{step * 1000 - lead_ms} milliseconds" if lead_ms else None)
    counts = bands.groupBy(slot.alias("slot"), F.when(inside, domain.cell_id()).alias("cell_id")).agg(F.count("*").alias("n"))
    return counts.select((F.col("slot.start") + F.expr(f"INTERVAL {lead_ms} MILLISECONDS")).alias("start"), "cell_id", "n")


def release_stream(events: DataFrame, domain: Domain, ledger: BudgetLedger, alpha: float, path: str, checkpoint: str, time: str = "ts", length_s: int = 86_400, delay_s: int = 3_600, slide_s: int | None = None, replay_seed: int | None = None, unique: str | None = None, lead_ms: int = 0):
    """Starts the release of a stream's windows into ``path``; every batch is written under its number, so a repeated batch replaces itself.

    The cells of a window that no record fell into are noised too: a batch lists all cells of each window that it closes.
    """
    ledger.charge(alpha * windows_per_record(length_s, slide_s), f"windows of {length_s} s")
    counts = window_counts(events, domain, time, length_s, delay_s, slide_s, unique=unique, lead_ms=lead_ms)

    def write(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        batch = batch.persist()
        closed = batch.select("start").distinct()
        full = closed.crossJoin(domain.frame(spark).select("cell_id")).join(batch, ["start", "cell_id"], "left")
        ident = F.concat_ws("|", F.unix_seconds("start"), "cell_id")
        z = secure_laplace(ident, 1 / alpha) if replay_seed is None else laplace(replay_seed, "window", ident, 1 / alpha)
        out = full.select("start", "cell_id", (F.coalesce("n", F.lit(0)) + z).alias("y"))
        out.write.mode("overwrite").parquet(f"{path}/batch={number}")
        batch.unpersist()

    return counts.writeStream.outputMode("append").foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def released_windows(spark: SparkSession, sf_dir: str, domain: Domain, alpha: float = 0.1, length_s: int = 86_400, delay_s: int = 3_600, seed: int = 42, lead_ms: int = 0) -> DataFrame:
    """Runs the events table as a stream to its end; the windows that closed."""
    source = spark.readStream.schema(spark.read.parquet(f"{sf_dir}/events.parquet").schema).parquet(f"{sf_dir}/events.parquet*")
    path = scratch(spark, "stream")
    run = release_stream(source, domain, BudgetLedger(alpha), alpha, f"{path}/out", f"{path}/state", "ts", length_s, delay_s, None, seed, lead_ms=lead_ms)
    run.awaitTermination()
    return spark.read.parquet(f"{path}/out").select("start", "cell_id", "y")
