"""A training corpus in five stages over ``documents``: language, near-duplicates, personal data, mixture, packing.

Each stage is written as Parquet in the cluster's shared folder and read again, so a lost executor repeats one stage's tasks
only. Stages before the last return the columns of documents; the last returns the places of pieces in sequences.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from chanreach.llm import langid, mixing, neardup, packing, pii
from chanreach.llm.common import stored, table
from chanreach.session import ship


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents without a language; ``lang`` becomes the network's label."""
    ship(spark)
    return langid.accepted(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates stays."""
    ship(spark)
    return neardup.kept_rows(docs)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Spans of personal data become their kind in angle brackets."""
    ship(spark)
    return pii.redact(docs)


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows of the mixed corpus: a document that is taken twice is there twice."""
    ship(spark)
    return mixing.mixed_rows(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces and their places in sequences."""
    ship(spark)
    return packing.pack(packing.pieces(docs))


STAGES = [
    ("language", language),
    ("near_duplicates", near_duplicates),
    ("personal_data", personal_data),
    ("mixture", mixture),
    ("packing", packed),
]

#: Trained networks and hashed sketches have no SQL form; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
