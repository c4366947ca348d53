"""Mixing sources to target weights.

Every document gets a hash-random key; keys are range-sorted within a source over
equal-width key buckets, word counts are prefix-summed in two levels (inside a bucket,
then over bucket totals), and each source is cut at its exact budget after as many
whole epochs as the budget holds.  Buckets hold about sqrt(rows) rows, so both levels
stay far below a task's memory at any input size, a hot source included.

Defined cases: null text has size 0; a null source is a source of its own, last in
order; a null ``doc_id`` hashes as the word null; keys come from the id and the text, so that
rows of one id are spread over the buckets, and only rows that repeat both share a key
(a tie, in order of size) and keep one share each; a source without words has target 0; a
very long text is one row; columns other than doc_id, source and text are only carried,
whatever their names; an empty table gives an empty mix.  There is one row of budgets for
each source, and they are ordered in one task.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ._base import aliased, lookup, materialise, table

WORD = r"[^\x20\x09-\x0D]+"
WEIGHTS = (3, 1, 2)
SHARE = 1.5
LIMIT = 2
SEED = "mix"


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def random_key(seed: str = SEED) -> Column:
    return F.md5(F.concat(F.lit(f"{seed}|"), F.coalesce(F.col("doc_id").cast("string"), F.lit("null")), F.lit("|"), F.md5(F.coalesce("text", F.lit("")))))


def sized(docs: DataFrame, seed: str = SEED) -> DataFrame:
    """One narrow row per document: id, source tag (null-safe), size and random key."""
    return docs.select(
        "doc_id",
        F.concat(F.when(F.col("source").isNull(), "1").otherwise("0"), F.coalesce("source", F.lit(""))).alias("src"),
        word_count(F.col("text")).alias("size"),
        random_key(seed).alias("rkey"),
    )


def budgets(sizes: DataFrame, weights: Sequence[int] = WEIGHTS, share: float = SHARE, limit: int = LIMIT) -> DataFrame:
    """Per source: size, target and whole epochs.  Water-filling: target = min(limit * size, level * weight)."""
    per = sizes.groupBy("src").agg(F.sum("size").alias("source_size"), F.count("*").alias("n_rows"))
    everything = W.partitionBy(F.lit(0))
    turn = F.row_number().over(everything.orderBy("src")) - 1
    pattern = F.array(*[F.lit(w) for w in weights])
    per = per.withColumn("weight", F.get(pattern, (turn % len(weights)).cast("int")))
    per = per.withColumn("top", F.col("source_size") * limit)
    by_ratio = everything.orderBy(F.col("top") / F.col("weight"), "src")
    before = F.coalesce(F.sum("top").over(by_ratio.rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    after = F.sum("weight").over(by_ratio.rowsBetween(0, W.unboundedFollowing))
    budget = F.sum("source_size").over(everything) * F.lit(float(share))
    per = per.withColumn("level", (budget - before) / after)
    fits = F.min(F.when(F.col("level") <= F.col("top") / F.col("weight"), F.struct(F.col("top") / F.col("weight"), "src", "level"))).over(everything)
    target = F.least(F.col("top").cast("double"), F.coalesce(fits["level"], F.lit(float("inf"))) * F.col("weight"))
    return per.select("src", "n_rows", "source_size", target.alias("target"))


def cuts(sizes: DataFrame, **options) -> DataFrame:
    """Per document: its source's size and target, and the words before it in its source's random order."""
    n = sizes.agg(F.count("*")).first()[0]
    buckets = max(1, round(n**0.5))
    place = (F.conv(F.substring("rkey", 1, 8), 16, 10).cast("long") * buckets / F.lit(2.0**32)).cast("long")
    held = sizes.withColumn("bucket", place)
    inside = W.partitionBy("src", "bucket").orderBy("rkey", "size").rowsBetween(W.unboundedPreceding, -1)
    rows = held.withColumn("inside", F.coalesce(F.sum("size").over(inside), F.lit(0)))
    totals = held.groupBy("src", "bucket").agg(F.sum("size").alias("bucket_size"))
    earlier = W.partitionBy("src").orderBy("bucket").rowsBetween(W.unboundedPreceding, -1)
    starts = totals.select("src", "bucket", F.coalesce(F.sum("bucket_size").over(earlier), F.lit(0)).alias("start"))
    per = materialise(budgets(sizes, **options), "mix-budgets")
    facts = lookup(starts.withColumn("n", F.lit(0)), per.withColumn("n_rows", F.lit(1)), ["src"], F.col("bucket")).drop("n")
    return rows.join(facts, ["src", "bucket"]).select("doc_id", "src", "size", "rkey", "source_size", "target", (F.col("start") + F.col("inside")).alias("before"))


def taken_words(cut: DataFrame) -> DataFrame:
    goal = F.floor(F.round("target", 3)).cast("long")
    epochs = F.when(F.col("source_size") > 0, F.floor(goal / F.col("source_size"))).otherwise(0).cast("long")
    rest = goal - epochs * F.col("source_size")
    part = F.greatest(F.lit(0).cast("long"), F.least(F.col("size"), rest - F.col("before")))
    return cut.withColumn("taken", epochs * F.col("size") + part)


def mix(docs: DataFrame, seed: str = SEED, **options) -> DataFrame:
    """doc_id, size, source_size, target, taken: the words that the mix takes of every document."""
    sizes = materialise(sized(docs, seed), "mix-sizes")
    return taken_words(cuts(sizes, **options)).select("doc_id", "size", "source_size", "target", "taken")


def mixed_rows(docs: DataFrame, seed: str = SEED, **options) -> DataFrame:
    """The mix as rows of ``docs``: one row per whole epoch, and the documents up to and with the one at the cut once more.

    Texts are not cut, so a source exceeds its budget by less than one document (and its exact repeats).
    Only per-source cut keys are joined to the texts; no text is shuffled for its order.
    """
    sizes = materialise(sized(docs, seed), "mix-sizes")
    cut = cuts(sizes, **options)
    goal = F.floor(F.round("target", 3)).cast("long")
    epochs = F.when(F.col("source_size") > 0, F.floor(goal / F.col("source_size"))).otherwise(0).cast("long")
    per = cut.withColumn("epochs", epochs).withColumn("rest", goal - epochs * F.col("source_size"))
    last = F.max(F.when((F.col("before") < F.col("rest")) & (F.col("size") > 0), F.col("rkey")))
    facts = materialise(per.groupBy("src").agg(F.count("*").alias("n_rows"), F.max("epochs").alias("epochs"), F.coalesce(last, F.lit("")).alias("last")), "mix-cuts")
    src = F.concat(F.when(F.col("source").isNull(), "1").otherwise("0"), F.coalesce("source", F.lit("")))
    held, back = aliased(docs, src=src, rkey=random_key(seed))
    found = lookup(held, facts, ["src"], F.col("rkey"))
    copies = (F.col("epochs") + F.when(F.col("rkey") <= F.col("last"), 1).otherwise(0)).cast("int")
    return found.withColumn("__copy", F.explode(F.array_repeat(F.lit(1), copies))).select(back)


def op5_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(table(spark, sf_dir, "documents").select("doc_id", "source", "text"))


OP5_SQL = r"""
WITH s AS (
  SELECT doc_id, (CASE WHEN source IS NULL THEN '1' ELSE '0' END) || coalesce(source, '') AS src,
         coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
         md5('mix|' || coalesce(doc_id::VARCHAR, 'null') || '|' || md5(coalesce(text, ''))) AS rkey
  FROM documents
), p AS (
  SELECT src, sum(size)::BIGINT AS source_size,
         [3, 1, 2][((row_number() OVER (ORDER BY src) - 1) % 3 + 1)::INT] AS weight
  FROM s GROUP BY src
), r AS (
  SELECT *, 2 * source_size AS top, (2 * source_size)::DOUBLE / weight AS ratio FROM p
), l AS (
  SELECT *, ((SELECT sum(source_size) FROM p)::DOUBLE * 1.5
             - coalesce(sum(top) OVER (ORDER BY ratio, src ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::DOUBLE)
            / (sum(weight) OVER (ORDER BY ratio, src ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING))::DOUBLE AS level
  FROM r
), t AS (
  SELECT src, source_size,
         least(top::DOUBLE, coalesce((SELECT arg_min(level, (ratio, src)) FROM l WHERE level <= ratio), 'inf'::DOUBLE) * weight) AS target
  FROM l
), g AS (
  SELECT *, floor(round(target, 3))::BIGINT AS goal,
         CASE WHEN source_size > 0 THEN floor(round(target, 3))::BIGINT // source_size ELSE 0 END AS epochs
  FROM t
), o AS (
  SELECT s.doc_id, s.size, g.source_size, g.target, g.epochs, g.goal - g.epochs * g.source_size AS rest,
         coalesce(sum(s.size) OVER (PARTITION BY src ORDER BY rkey, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before
  FROM s JOIN g USING (src)
)
SELECT doc_id, size, source_size, target,
       (epochs * size + greatest(0, least(size, rest - before)))::BIGINT AS taken
FROM o
"""
