"""A corpus from documents to packed sequences, stage by stage. Every stage works on all that the one before kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from heavysets.llm import stages
from heavysets.llm.common import scratch, written


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return stages.keep_languages(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return stages.drop_near_duplicates(docs)


def repeated_spans(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return stages.drop_repeated_spans(docs)


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return stages.mix_sources(docs)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    from heavysets import _tokenizer_assets

    return stages.pack_sequences(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [
    ("language ID", language),
    ("MinHash near-dedup", near_duplicates),
    ("substring dedup", repeated_spans),
    ("mixing sources", mixing),
    ("best-fit packing", packing),
]

#: SQL has neither the sketches nor the chunking nor the flight; the stages are tested against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages; what a stage wrote on its way goes once its result is written."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES[:-1]:
        with scratch() as tables:
            docs = tables.keep(written(stage(spark, docs, sf_dir)))
    return STAGES[-1][1](spark, docs, sf_dir)
