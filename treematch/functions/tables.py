"""Cutting lineage: a DataFrame written once to the shared folder and read back."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The session's checkpoint folder, else the warehouse; a folder of one machine is made only in local mode."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        house = spark.conf.get("spark.sql.warehouse.dir")
        if house.startswith("file:"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        return house.rstrip("/")
    made = tempfile.mkdtemp(prefix="treematch-")
    spark.sparkContext.setCheckpointDir(made)
    return f"file://{made}"


def tables_dir(spark: SparkSession) -> str:
    return f"{shared_dir(spark)}/tables/{spark.sparkContext.applicationId}"


def drop_tables(spark: SparkSession) -> None:
    """Removes all tables that this application has written here. Frames read from them can't be used afterwards."""
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(tables_dir(spark))
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


SHUFFLE_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
_PASSING: list[list[str]] = []


@contextmanager
def without_exchanges(spark: SparkSession) -> Iterator[None]:
    """Exchange files behind an action in here are removed once it has ended; a retry within it still finds them."""
    before = spark.conf.get(SHUFFLE_CLEANUP, "false")
    spark.conf.set(SHUFFLE_CLEANUP, "true")
    try:
        yield
    finally:
        spark.conf.set(SHUFFLE_CLEANUP, before)


@contextmanager
def without_broadcasts(spark: SparkSession) -> Iterator[None]:
    """No join planned in here broadcasts a side for the size of its files. Copies, and lists of ids that compress well, are many times as large in
    the driver's memory as on disk."""
    names = ("spark.sql.autoBroadcastJoinThreshold", "spark.sql.adaptive.autoBroadcastJoinThreshold")
    before = {name: spark.conf.get(name, None) for name in names}
    for name in names:
        spark.conf.set(name, "-1")
    try:
        yield
    finally:
        for name, value in before.items():
            spark.conf.unset(name) if value is None else spark.conf.set(name, value)


@contextmanager
def passing_tables(spark: SparkSession) -> Iterator[None]:
    """Tables written in here are removed at its end; frames read from them can't be used afterwards."""
    made: list[str] = []
    _PASSING.append(made)
    try:
        yield
    finally:
        _PASSING.pop()
        for name in made:
            path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(name)
            path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def materialize(df: DataFrame, name: str) -> DataFrame:
    spark = df.sparkSession
    path = f"{tables_dir(spark)}/{name}-{uuid.uuid4().hex}"
    if _PASSING:
        _PASSING[-1].append(path)
    with without_exchanges(spark):
        df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)
