"""The registered queries of the training-data operators: thin contracts over the operators."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from eventrules.llm import bpe, exactdup, hostrules, language, linedup, neardup, packing, pii, quality, secretscan, sql
from eventrules.llm.common import load


def op1_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.round_trip(load(spark, sf_dir, "documents"))


def op2_neardup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(load(spark, sf_dir, "documents")).drop("first")


def op3_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.classify(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels"))


def op4_exactdup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exactdup.exact_duplicates(load(spark, sf_dir, "documents"))


def op5_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.digest(pii.find(load(spark, sf_dir, "documents")))


def op6_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language.identify(load(spark, sf_dir, "documents"))


def op7_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secretscan.digest(secretscan.scan(load(spark, sf_dir, "documents")))


def op8_hostrules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return hostrules.judge(load(spark, sf_dir, "documents"))


def op9_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(load(spark, sf_dir, "documents"))


def op10_linedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return linedup.digest(linedup.clean(load(spark, sf_dir, "documents")))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_bpe, op2_neardup, op3_quality, op4_exactdup, op5_pii, op6_language, op7_secrets, op8_hostrules, op9_packing, op10_linedup)}


def oracle_sql() -> dict[str, str]:
    return {"op2_neardup": sql.NEARDUP, "op4_exactdup": sql.EXACTDUP, "op8_hostrules": sql.host_rules()}
