"""The corpus pipeline: five stages over `documents`, each a table that the next one reads."""
from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from geotwin.llm import linededup, mixing, neardup, packing, quality
from geotwin.llm.common import load, written

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier (fitted on labelled rows of `docs`) does not reject."""
    docs = docs.select(*COLUMNS)
    return quality.kept_documents(docs, quality.learn(docs, load(spark, sf_dir, "labels")))


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without the lines that an earlier document holds."""
    return linededup.deduplicate(docs.select(*COLUMNS))


def neardup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates."""
    return neardup.one_row_of_each(docs.select(*COLUMNS))


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents repeated towards their sources' target weights."""
    return mixing.replicate(docs.select(*COLUMNS)).select(*COLUMNS)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents with their sequences and offsets."""
    return packing.pack_documents(docs)


STAGES = [("quality classifier", quality_stage), ("line dedup", line_stage), ("near dedup", neardup_stage), ("mixing", mixing_stage), ("packing", packing_stage)]
#: A classifier, banded signatures and a tokenizer are not SQL; tests hold the stages against brute-force versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = written(docs, f"stage-{k}")
    return docs
