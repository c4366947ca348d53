"""Joins of rows to one fact for each key, when some keys own very many rows."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: A key is heavy when it owns more than 1/HEAVY of the rows, so there are fewer than HEAVY such keys.
HEAVY = 512
SALTS = 4096


def attach(rows: DataFrame, facts: DataFrame, key: Sequence[str], value: str, spread: Column) -> DataFrame:
    """``rows`` with ``value`` of ``facts`` (key, value, n_rows: a key's rows), null where there is none.

    Heavy keys' facts are broadcast, fewer than ``HEAVY`` of them; their rows are spread by a salt
    through the shuffled join that serves the other keys.
    """
    total = facts.agg(F.sum("n_rows")).first()[0] or 0
    heavy = facts.where(F.col("n_rows") * HEAVY > total).select(*key, F.col(value).alias("__heavy"))
    light = facts.where(F.col("n_rows") * HEAVY <= total).select(*key, F.col(value).alias("__light"), F.lit(0).alias("__salt"))
    hit = rows.join(F.broadcast(heavy), list(key), "left")
    salted = hit.withColumn("__salt", F.when(F.col("__heavy").isNull(), 0).otherwise(1 + F.pmod(F.xxhash64(spread), F.lit(SALTS))).cast("int"))
    return salted.join(light, [*key, "__salt"], "left").select(*rows.columns, F.coalesce("__heavy", "__light").alias(value))
