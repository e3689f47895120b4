"""Shared pieces of the text operators: lineage cuts, word definitions, cached tokenizers.

Conventions that every operator of this folder follows:

* a null text counts as an empty text, a null doc_id keeps its row;
* helper columns start with ``__tm_``, so columns that come with the input never clash with them;
* an empty table gives an empty result with the same schema.
"""

from __future__ import annotations

import ctypes
import gc
import re
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

# Words are runs of anything but these six white-space characters.
WORD_SQL = r"[^\x20\x09-\x0D]+"
WORD_RE = re.compile(r"[^\x20\x09-\x0D]+")
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = "abcdefghijklmnopqrstuvwxyz"
SHUFFLE_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
ASCII_LOWER = str.maketrans(UPPER, LOWER)


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: the session's checkpoint folder, else the warehouse. A folder of one machine is made only
    in local mode, where driver and executors are one process; a cluster without a shared folder is an error."""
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


_PASSING: list[list[str]] = []


@contextmanager
def passing_tables(spark: SparkSession) -> Iterator[None]:
    """Tables written in here are removed at its end, and exchange files behind an action in here when it ends; frames read from the tables can't be
    used afterwards, but for those that ``materialize`` was told stay."""
    made: list[str] = []
    before = spark.conf.get(SHUFFLE_CLEANUP, "false")
    spark.conf.set(SHUFFLE_CLEANUP, "true")
    _PASSING.append(made)
    try:
        yield
    finally:
        _PASSING.pop()
        spark.conf.set(SHUFFLE_CLEANUP, before)
        for name in made:
            path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(name)
            path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def materialize(df: DataFrame, name: str, stays: bool = False) -> DataFrame:
    """Write ``df`` once as Parquet in the shared folder and read it back: cuts the lineage,
    survives lost executors, and later reads prune columns. The exchanges behind it are removed once it is written, as nothing reads
    them again; a retry within the write still finds them. ``stays``: the table outlives the innermost ``passing_tables`` and goes with the next one."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/tables/{name}-{uuid.uuid4().hex}"
    if len(_PASSING) > stays:
        _PASSING[-1 - stays].append(path)
    before = spark.conf.get(SHUFFLE_CLEANUP, "false")
    spark.conf.set(SHUFFLE_CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(SHUFFLE_CLEANUP, before)
    return spark.read.schema(df.schema).parquet(path)


HOT_LINES, LEAST_HOT = 1000, 256


def join_lines(rows: DataFrame, lines: DataFrame, key: str, total: int, parts: int | None = None) -> DataFrame:
    """``rows`` with the line of their ``key``; ``lines`` has one per key and its number of rows in ``__tm_rows``, ``total`` is the
    number of rows. Keys with more than a thousandth of all rows, so fewer than ``HOT_LINES``, have their lines broadcast and
    their rows stay where they are; the other rows meet their lines by a shuffle. So no task gets a hot key's rows. ``parts``: tasks that
    write the lines, where they are known to be few."""
    lines = materialize(lines.coalesce(parts) if parts else lines, "lines")
    hot = F.col("__tm_rows") > max(LEAST_HOT, total // HOT_LINES)
    if lines.where(hot).isEmpty():
        return rows.join(lines.drop("__tm_rows"), key)
    few, many = F.broadcast(lines.where(hot).drop("__tm_rows")), lines.where(~hot).drop("__tm_rows")
    cold = rows.join(F.broadcast(lines.where(hot).select(key)), key, "left_anti").join(many, key)
    return cold.unionByName(rows.join(few, key))


def ascii_lower(c: Column) -> Column:
    """Lower-case A-Z only; null counts as empty."""
    return F.translate(F.coalesce(c, F.lit("")), UPPER, LOWER)


def words_of(text: str | None) -> list[str]:
    return WORD_RE.findall(text) if text else []


def byte_words(text: str | None) -> list[bytes]:
    """The words in UTF-8, A-Z lower-cased. Bytes split at the same six characters and lower-case only A-Z."""
    return text.encode("utf-8", "surrogatepass").lower().split() if text else []


def id_bucket(doc_id: Column, modulus: int) -> Column:
    """crc32 of the id's text, modulo; a null id counts as the empty text (bucket 0)."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % F.lit(modulus)


def slices(batches, step: int = 512):
    """Arrow batches in pieces of ``step`` rows, so that few texts are Python objects at a time."""
    for batch in batches:
        for a in range(0, batch.num_rows, step):
            yield batch.slice(a, step)


_REMEMBERED: list = []


def remembered(cached):
    """Marks a function whose cache (``lru_cache``) a worker process keeps from task to task."""
    _REMEMBERED.append(cached)
    return cached


def forget(keep=None) -> None:
    """Drops what other operators remember in this worker process. Workers serve one stage after another, and vocabularies and pieces of a stage that
    is done would stay beside what the next one holds; freed memory goes back to the system."""
    idle = [f for f in _REMEMBERED if f is not keep and f.cache_info().currsize]
    for f in idle:
        f.cache_clear()
    if idle:
        gc.collect()
        pa.default_memory_pool().release_unused()
        trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc only
        if trim:
            trim(0)


class Memo(dict):
    """A dict that computes what it lacks. It has two generations of ``limit`` entries: what is used again moves to the young one, the
    old one is dropped when the young one is full; so memory is bounded and frequent keys stay."""

    def __init__(self, compute, limit: int = 150_000):
        super().__init__()
        self._compute, self._limit, self._old = compute, limit, {}

    def __missing__(self, key):
        value = self._old.get(key)
        if value is None:
            value = self._compute(key)
        self.put(key, value)
        return value

    def put(self, key, value) -> None:
        if len(self) >= self._limit:
            self._old = dict(self)
            self.clear()
        self[key] = value
