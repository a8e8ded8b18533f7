"""The corpus queries that ``__spark_entry__`` registers, with production parameters, and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, id_store, licenses, media, mixing, quality, rules, simhash, substrings, token_counts
from .common import table


def tokenizer(name: str) -> str:
    from treeqr import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.count_tokens(table(spark, sf_dir, "documents"), tokenizer("byte_bpe_50k.json"))


def op3_id_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    store = id_store.write_ids(table(spark, sf_dir, "documents"), tokenizer("word_bpe_49k.json"), end_id=1)
    return id_store.read_ids(spark, store)


def op5_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encode_decode(table(spark, sf_dir, "documents"), tokenizer("word_bpe_49k.json"))


def op2_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.sniff(media.store_texts(table(spark, sf_dir, "documents")))


def op4_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicate_groups(table(spark, sf_dir, "documents"), words=3, most=2)


def op6_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substrings.remove_repeats(table(spark, sf_dir, "documents"), window=35)


def op7_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Targets to six places and positions to nine: the last bits of a quotient are not the same everywhere."""
    plan = mixing.plan_mix(table(spark, sf_dir, "documents"))
    return plan.withColumns({"target": F.round("target", 6), "first_position": F.round("first_position", 9), "last_position": F.round("last_position", 9)})


def op8_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan_licenses(table(spark, sf_dir, "documents"))


def op9_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return quality.score_quality(docs, quality.train(docs, table(spark, sf_dir, "labels")))


def op10_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rules.judge(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


QUERIES = {f.__name__: f for f in (op1_token_counts, op2_media, op3_id_store, op4_simhash, op5_bpe, op6_substrings, op7_mixing, op8_licenses, op9_quality, op10_rules)}
SQL: dict[str, str] = {"op7_mixing": mixing.SQL}
