"""The queries of this subpackage and, where SQL can say the same, their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import bpe, chat, exactdedup, langid, linededup, media, mixing, neardup, sharding, toxicity
from .common import table


def vocabulary(name: str) -> str:
    from hubwalk import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.round_trip(table(spark, sf_dir, "documents"), vocabulary("byte_bpe_50k.json"))


def op2_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.select(table(spark, sf_dir, "documents"))


def op3_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.held_out_report(table(spark, sf_dir, "documents"), vocabulary("piece_bpe_32k.model"))


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.held_out_report(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op5_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return linededup.report(table(spark, sf_dir, "documents"))


def op6_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exactdedup.find_copies(table(spark, sf_dir, "documents"))


def op7_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.store_and_describe(table(spark, sf_dir, "documents"))


def op8_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.report(table(spark, sf_dir, "conversations"), vocabulary("byte_bpe_50k.json"))


def op9_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.place(table(spark, sf_dir, "documents").select("doc_id"), "doc_id").select("doc_id", "slot", "shard")


def op10_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.find_groups(table(spark, sf_dir, "documents"), words=4)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (op1_bpe, op2_mixing, op3_language, op4_toxicity, op5_line_dedup, op6_exact_dedup, op7_media, op8_chat, op9_sharding, op10_near_dedup)}
ORACLE_SQL: dict[str, str] = {"op2_mixing": mixing.oracle(), "op5_line_dedup": linededup.oracle(), "op6_exact_dedup": exactdedup.ORACLE, "op8_chat": chat.oracle(), "op9_sharding": sharding.oracle(), "op10_near_dedup": neardup.ORACLE}
