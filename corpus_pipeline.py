"""Documents to packed sequences: five stages, each written as Parquet and read again by the next.

Every stage but the last returns the columns of ``documents``. Each works on all rows that its
predecessor kept; what a stage does with nulls, empty and repeated texts is said in its module.
"""

from __future__ import annotations

from gridpull import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from gridpull.llm import exact_dedup, near_dedup, packing, quality_rules, toxicity
from gridpull.sources.tables import table
from gridpull.sources.workspace import materialise


def drop_bad(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality_rules.keep_good(docs)


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return toxicity.drop_toxic(docs, table(spark, sf_dir, "labels"))


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return exact_dedup.drop_copies(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return near_dedup.drop_near(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.packed(docs, _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [
    ("quality_rules", drop_bad),
    ("toxicity", drop_toxic),
    ("exact_dedup", drop_copies),
    ("near_dedup", drop_near_copies),
    ("packing", pack),
]

#: Scores and signatures are not SQL; tests hold each stage against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The packed sequences of ``documents``."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = materialise(stage(spark, docs, sf_dir), name)
    return docs
