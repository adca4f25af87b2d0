"""Queries over the ten operators, by name: each takes (spark, sf_dir) and reads its whole tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import langid, media, mixing, neardup, packing, pii, quality, suffixtree, vectors, warc
from .common import table


def op4_bound_certified_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(packing.pieces(table(spark, sf_dir, "documents")))


def op1_suffix_tree_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffixtree.score(table(spark, sf_dir, "documents"))


def op2_bigru_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.identify(table(spark, sf_dir, "documents"))


def op3_warc_dictionary(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.round_trip(table(spark, sf_dir, "pages"))


def op5_nbsvm_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op6_itq_neardup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return vectors.link(table(spark, sf_dir, "embeddings"))


def op7_bayes_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.link(table(spark, sf_dir, "documents"))


def op8_mixture_split_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents")).drop("source")


def op9_interleaved_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.text_media(table(spark, sf_dir, "documents"))


def op10_semimarkov_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.find(table(spark, sf_dir, "documents"))


QUERIES = {f.__name__: f for f in (op1_suffix_tree_score, op2_bigru_language, op3_warc_dictionary, op4_bound_certified_packing, op5_nbsvm_quality, op6_itq_neardup, op7_bayes_minhash, op8_mixture_split_tree, op9_interleaved_media, op10_semimarkov_pii)}
ORACLES: dict[str, str] = {}
