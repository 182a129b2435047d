"""Registered queries of the training-data operators, each over its whole table with production parameters."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import bpe, chat, exact_topk, inverted_multi_index, language_id, mixing, ngram_lm, quality, secrets, simhash
from .common import table


def op1_kneser_ney(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_lm.train_and_score(table(spark, sf_dir, "documents"))


def op7_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.taken(table(spark, sf_dir, "documents"))


def op8_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.round_trip(table(spark, sf_dir, "documents"))


def op5_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(table(spark, sf_dir, "documents"))


def op3_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_id.identify(table(spark, sf_dir, "documents"))


def op6_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.digest(table(spark, sf_dir, "documents"))


def op2_exact_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_topk.top_k(table(spark, sf_dir, "embeddings"))


def op9_multi_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return inverted_multi_index.nearest_neighbours(table(spark, sf_dir, "embeddings"))


def op10_perspectives(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.rotate(table(spark, sf_dir, "conversations"))


def op4_co_training(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


QUERIES = {"op4_co_training": op4_co_training, "op10_perspectives": op10_perspectives, "op9_multi_index": op9_multi_index, "op2_exact_topk": op2_exact_topk, "op6_secret_scan": op6_secret_scan, "op3_language_id": op3_language_id, "op5_simhash": op5_simhash, "op1_kneser_ney": op1_kneser_ney, "op7_mix_sources": op7_mix_sources, "op8_byte_bpe": op8_byte_bpe}
ORACLE: dict[str, str] = {"op2_exact_topk": exact_topk.ORACLE_SQL, "op10_perspectives": chat.ORACLE_SQL}
