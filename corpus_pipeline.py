"""A corpus from raw documents to packed sequences: quality rules, exact and near duplicates, source mix, packing.

Each stage takes (spark, docs, sf_dir) and works on all rows that the stage before it kept. All stages but the last return
the columns of ``documents``; the mix may hold a document several times or in part, and the last stage returns the pieces with their places."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from treematch.llm import apportion, content_sort, fertility, packing, similar
from treematch.llm.common import materialize, passing_tables
from treematch.llm.encoding import vocabulary


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return fertility.keep_good(docs, vocabulary("piece_bpe_32k.model"))


def exact_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return content_sort.drop_duplicates(docs)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return similar.keep_first(docs)


def source_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return apportion.apply_mix(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs, vocabulary("byte_bpe_50k.json"))


STAGES = [
    ("quality_rules", quality_rules),
    ("exact_dedup", exact_dedup),
    ("near_dedup", near_dedup),
    ("source_mix", source_mix),
    ("packing", packed),
]

# SQL can't tokenise with the vocabularies of the first and the last stage.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; each but the last is written and read again, as a scheduler would, and what it has written beside that goes."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES):
        if k == len(STAGES) - 1:
            return stage(spark, docs, sf_dir)
        with passing_tables(spark):
            docs = materialize(stage(spark, docs, sf_dir), name, stays=True)
