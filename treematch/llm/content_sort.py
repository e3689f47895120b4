"""Exact duplicates by sorting contents (DataFrame functions only).

The normalised texts (A-Z lower-cased) are range-partitioned by splitters that Spark samples, each partition is sorted externally,
and neighbours that are equal as a whole form a run; the run's row of the largest id stays. Splitters are samples of a bounded
start of the text and its hash, so that they stay small; equal texts agree in both, hence lie in one range, side by side.

A text with more than a ten-thousandth of all rows (and more than ``LEAST_HOT``) is hot: fewer than ``HOT`` texts, told by a count of
hashes before the sort. Only hot texts get a salt as a last part of the range key, one for each such share of rows, so they spread over
ranges; the heads of their runs (at most 2 * ``HOT`` rows) meet in a second sort and are compared as a whole again. No hash ever decides.

Defined results: null text = empty text; all empty texts are one group; rows that repeat an id are
separate rows (one of them stays); null ids lose against any id; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from treematch.llm.common import ascii_lower, materialize

HOT = 10_000
LEAST_HOT = 64
PREFIX = 32


def _id_order() -> Column:
    return F.col("__tm_id").desc_nulls_last()


def _hot(docs: DataFrame) -> DataFrame:
    """Hash and number of salts of every hot text: one line for a ten-thousandth of all rows or more, so fewer than ``HOT``."""
    counts = docs.select(F.xxhash64(ascii_lower(F.col("text"))).alias("__tm_hash")).groupBy("__tm_hash").agg(F.count(F.lit(1)).alias("__tm_n"))
    counts = materialize(counts.where(F.col("__tm_n") > LEAST_HOT), "content-counts")
    share = F.greatest(F.lit(LEAST_HOT), F.floor(F.lit(docs.count()) / HOT))
    return counts.where(F.col("__tm_n") > share).select("__tm_hash", F.ceil(F.col("__tm_n") / share).cast("long").alias("__tm_salts"))


def _runs(docs: DataFrame, carry: list[str], hot: DataFrame, which: Column | None = None) -> DataFrame:
    """Rows with the place, largest id and size of their run; heads of hot texts carry the text, ``__tm_hot`` (null for others). ``which``: the rows meant."""
    norm = ascii_lower(F.col("text"))
    keyed = docs.select(*carry, F.col("doc_id").alias("__tm_id"), norm.alias("__tm_norm"), F.monotonically_increasing_id().alias("__tm_row"))
    keyed = keyed.withColumns({"__tm_start": F.substring("__tm_norm", 1, PREFIX), "__tm_hash": F.xxhash64("__tm_norm")})
    spread = keyed.join(F.broadcast(hot), "__tm_hash", "left")
    spread = spread if which is None else spread.where(which)
    spread = spread.withColumn("__tm_salt", F.coalesce(F.pmod(F.xxhash64("__tm_row"), F.col("__tm_salts")), F.lit(0)).cast("int"))
    # The range key is part of the window's keys, so the window adds no exchange of its own and compares the whole texts of neighbours.
    cut = ["__tm_start", "__tm_hash", "__tm_salt"]
    same = Window.partitionBy(*cut, "__tm_norm")
    place = F.row_number().over(same.orderBy(_id_order()))
    return spread.repartitionByRange(*cut).select(
        *carry,
        "__tm_id",
        "__tm_salt",
        place.alias("__tm_rn"),
        F.max("__tm_id").over(same).alias("__tm_top"),
        F.count(F.lit(1)).over(same).alias("__tm_n"),
        F.when(F.col("__tm_salts").isNotNull(), F.col("__tm_norm")).alias("__tm_hot"),
        "__tm_norm",
    )


def _whole(heads: DataFrame) -> DataFrame:
    """Heads of hot texts with the place, largest id and size of the whole group."""
    same = Window.partitionBy("__tm_hot")
    return heads.select(
        "*",
        F.row_number().over(same.orderBy(F.col("__tm_top").desc_nulls_last(), "__tm_salt")).alias("__tm_grn"),
        F.max("__tm_top").over(same).alias("__tm_gtop"),
        F.sum("__tm_n").over(same).alias("__tm_gn"),
    )


def mark_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256 for every row of ``docs``."""
    runs = _runs(docs, ["doc_id"], _hot(docs)).withColumns({
        "__tm_sha": F.sha2(F.col("__tm_norm").cast("binary"), 256),
        "__tm_split": F.col("__tm_hot").isNotNull(),
        "__tm_hot": F.when(F.col("__tm_rn") == 1, F.col("__tm_hot")),
    })
    runs = materialize(runs.drop("__tm_norm", "__tm_id"), "content-runs")
    heads = _whole(runs.where("__tm_split and __tm_rn = 1")).select("__tm_sha", "__tm_salt", F.lit(True).alias("__tm_split"), "__tm_grn", "__tm_gtop", "__tm_gn")
    # A hot run's rows learn of their group by its digest and salt; a group's figures come from whole texts.
    met = runs.join(F.broadcast(heads), ["__tm_sha", "__tm_salt", "__tm_split"], "left")
    return met.select(
        "doc_id",
        F.when(F.col("__tm_split"), F.col("__tm_gtop")).otherwise(F.col("__tm_top")).alias("keep_id"),
        F.when(F.col("__tm_split"), F.col("__tm_gn")).otherwise(F.col("__tm_n")).cast("long").alias("group_size"),
        ((F.col("__tm_rn") == 1) & (~F.col("__tm_split") | (F.col("__tm_grn") == 1))).alias("kept"),
        F.col("__tm_sha").alias("text_sha256"),
    )


def drop_duplicates(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` that stay, all columns kept. Texts are shuffled once and not written here; the heads of hot runs meet in a second sort."""
    hot = _hot(docs)
    heads = lambda which: _runs(docs, docs.columns, hot, which).where("__tm_rn = 1")
    once = heads(F.col("__tm_salts").isNull()).select(*docs.columns)
    return once.unionByName(_whole(heads(F.col("__tm_salts").isNotNull())).where("__tm_grn = 1").select(*docs.columns))
