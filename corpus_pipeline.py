"""A training corpus from ``documents``: five of the training-data operators, one after the other.

Every stage works on all rows that its predecessor kept and is written as Parquet in the
shared folder before the next one reads it.
"""

from __future__ import annotations

from quietcells import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quietcells.llm import langid, mixing, pieces, rules, widehash
from quietcells.llm._base import aliased, materialise, table

#: A document is rejected when its language cannot be told or no language has this share of its letters, recognised.
LEAST_SHARE = 0.5


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps documents whose language is told."""
    held, back = aliased(docs, text=F.col("text"))
    found = langid.identify(held, langid.train(docs), keep=tuple(c for c in held.columns if c != "text"))
    return found.where((F.col("lang_pred") != langid.UND) & (F.col("score") >= LEAST_SHARE)).select(back)


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps documents that pass the base rules and are no robust outliers of their language and source."""
    return rules.filtered(docs)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document, that of the smallest id, of each group of texts that share 0.8 of their 5-word shingles."""
    return widehash.dedup(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Takes every source to its target weight; documents of a repeated source appear once per epoch."""
    return mixing.mixed_rows(docs)


def encode_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Piece ids of every document of the mix, and whether decoding them gives its text back; columns that have these names already give way."""
    keep = [c for c in docs.columns if c not in ("text", "ids", "n_pieces", "exact")]
    return pieces.encoded(docs, _tokenizer_assets.path("piece_bpe_32k.model"), keep)


STAGES = [
    ("language_id", language_id),
    ("quality_rules", quality_rules),
    ("near_dedup", near_dedup),
    ("mix_sources", mix_sources),
    ("encode_pieces", encode_pieces),
]

#: The stages learn, iterate and encode beyond what SQL expresses; tests hold them against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = materialise(stage(spark, docs, sf_dir), f"pipeline-{name}", "zstd")
    return docs
