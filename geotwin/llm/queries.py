"""The opN_ queries: thin digests of the operators of this folder over whole tables, and their SQL where SQL can say it."""
from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import hostrules, langid, linededup, media, mixing, neardup, packing, quality, records, suffixes
from .common import load


def op1_hyperdimensional_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.identify_documents(load(spark, sf_dir, "documents"))


def op2_difference_cover(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffixes.repeat_digest(load(spark, sf_dir, "documents"))


def op3_nnls_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(load(spark, sf_dir, "documents"))


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return linededup.line_digest(load(spark, sf_dir, "documents"))


def op5_host_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return hostrules.judge_documents(load(spark, sf_dir, "documents"))


def op6_binary_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    return records.read_records(spark, records.write_files(load(spark, sf_dir, "documents")))


def op7_probminhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.classes(load(spark, sf_dir, "documents"))


def op8_poisson_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix_documents(load(spark, sf_dir, "documents"))


def op9_audio_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.digest(load(spark, sf_dir, "documents"))


def op10_quality_svm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.score_documents(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_hyperdimensional_langid": op1_hyperdimensional_langid,
    "op2_difference_cover": op2_difference_cover,
    "op3_nnls_packing": op3_nnls_packing,
    "op4_line_dedup": op4_line_dedup,
    "op5_host_rules": op5_host_rules,
    "op6_binary_records": op6_binary_records,
    "op7_probminhash": op7_probminhash,
    "op8_poisson_mixing": op8_poisson_mixing,
    "op9_audio_features": op9_audio_features,
    "op10_quality_svm": op10_quality_svm,
}
SQL: dict[str, str] = {"op4_line_dedup": linededup.ORACLE_SQL, "op5_host_rules": hostrules.ORACLE_SQL, "op8_poisson_mixing": mixing.ORACLE_SQL}
