"""Registered queries of the text operators, and their SQL where SQL can express them.

Every query reads its whole table through Spark's readers and returns its operator's full result."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treematch.llm import addressable, apportion, content_sort, context_mixing, discriminant, fertility, packing, secrets, slot_table, vantage
from treematch.llm.common import id_bucket
from treematch.llm.encoding import vocabulary

SHARD_NAMES = tuple(f"shard-{k:03d}" for k in range(slot_table.SHARDS))


def _docs(spark: SparkSession, sf_dir: str, *columns: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet").select(*(columns or "*"))


def op1_token_efficiency(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.scan(_docs(spark, sf_dir, "doc_id", "text"), vocabulary("byte_bpe_50k.tiktoken"))


def op2_quadratic_discriminant(spark: SparkSession, sf_dir: str) -> DataFrame:
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "quality")
    return discriminant.score(_docs(spark, sf_dir, "doc_id", "text"), labels, id_bucket(F.col("doc_id"), 5) == 0)


def op3_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return apportion.mix(_docs(spark, sf_dir)).select("doc_id", "size", "source_size", "target", "taken")


def op4_slot_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    return slot_table.place(_docs(spark, sf_dir, "doc_id", "source"), "doc_id", SHARD_NAMES).select("doc_id", "source", "slot", "shard")


def op5_content_sort(spark: SparkSession, sf_dir: str) -> DataFrame:
    return content_sort.mark_duplicates(_docs(spark, sf_dir, "doc_id", "text"))


def op6_addressable_codes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return addressable.round_trip(_docs(spark, sf_dir, "doc_id", "text"), vocabulary("word_bpe_49k.json"))


def op7_tokeniser_fertility(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fertility.judge(_docs(spark, sf_dir, "doc_id", "text", "lang"), vocabulary("piece_bpe_32k.model"))


def op8_context_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return context_mixing.score(_docs(spark, sf_dir, "doc_id", "text"), id_bucket(F.col("doc_id"), 7) == 2)


def op9_vantage_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    linked = vantage.cluster(_docs(spark, sf_dir, "doc_id", "text"))
    return linked.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def op10_bin_completion(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_docs(spark, sf_dir, "doc_id", "text"), vocabulary("byte_bpe_50k.json"))


_QUERIES = (
    op1_token_efficiency, op2_quadratic_discriminant, op3_source_mix, op4_slot_table, op5_content_sort, op6_addressable_codes,
    op7_tokeniser_fertility, op8_context_mixing, op9_vantage_simhash, op10_bin_completion,
)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in _QUERIES}


def oracle_sql() -> dict[str, str]:
    owner = ",".join(map(str, slot_table.slot_table(SHARD_NAMES)))
    placed = f"CAST((('0x' || substr(md5(CAST(doc_id AS VARCHAR)), 1, 8))::UBIGINT % {slot_table.SLOTS}) AS INTEGER)"
    lower = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    return {
        "op4_slot_table": f"""
            WITH t AS (SELECT string_split('{owner}', ',') AS owner),
            d AS (SELECT doc_id, source, {placed} AS slot FROM documents)
            SELECT doc_id, source, slot, CAST(owner[slot + 1] AS INTEGER) AS shard FROM d, t""",
        "op5_content_sort": f"""
            WITH n AS (SELECT doc_id, {lower} AS norm FROM documents),
            g AS (SELECT norm, max(doc_id) AS keep_id, count(*) AS group_size FROM n GROUP BY norm)
            SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, sha256(norm) AS text_sha256
            FROM n JOIN g USING (norm)""",
    }
