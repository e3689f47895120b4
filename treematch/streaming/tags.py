"""Matching on streams of tags, and window queries on event streams.

A tag is (doc_id, seq, kind, label, ts). Tags of a document may come out of order; those ahead of their turn wait in state. A matcher per
document emits whenever the outermost open element of the top branch node closes and forgets what it held, so state is one
fragment. A document that stays silent for ``timeout_ms`` of processing time is closed as if its text had ended there."""

from __future__ import annotations

import pickle
import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from treematch.functions.tables import shared_dir
from treematch.operators.kernel import Element, Matcher
from treematch.plans.pattern import GROUP, Pattern

_PROVIDER = "spark.sql.streaming.stateStore.providerClass"
_ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
TAGS = "doc_id long, seq long, kind string, label string"


class TagReader:
    """Numbers a document's elements as tags come in and drives a matcher."""

    def __init__(self, p: Pattern):
        self.rows: list[tuple] = []
        self.m = Matcher(p, self.rows.append, early=True)
        self.next_seq, self.count, self.waiting = 1, 0, {}

    def feed(self, tags: Iterator[tuple[int, str, str]]) -> None:
        for seq, kind, label in tags:
            if seq >= self.next_seq:  # a repeated tag is dropped
                self.waiting.setdefault(seq, (kind, label))
        while self.next_seq in self.waiting:
            kind, label = self.waiting.pop(self.next_seq)
            if kind == "open":
                self.count += 1
                self.m.open(Element(self.count, label, self.next_seq, len(self.m.path) + 1))
            else:
                self.m.close(self.next_seq)
            self.next_seq += 1

    def end(self) -> None:
        self.m.finish(self.next_seq)

    def taken(self) -> list[tuple]:
        out = list(self.rows)
        self.rows.clear()
        return out


class _Processor(StatefulProcessor):
    def __init__(self, pattern: Pattern, timeout_ms: int | None):
        self.pattern, self.timeout_ms = pattern, timeout_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.state = handle.getValueState("reader", "blob binary")

    def _frame(self, doc_id: int, rows: list[tuple]) -> pd.DataFrame:
        out = {"doc_id": [doc_id] * len(rows)}
        for k, n in enumerate(self.pattern.returned):
            out[n.name] = [",".join(map(str, r[k])) if n.role == GROUP else r[k] for r in rows]
        return pd.DataFrame(out)

    def _load(self) -> TagReader:
        return pickle.loads(self.state.get()[0]) if self.state.exists() else TagReader(self.pattern)

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
        reader = self._load()
        for part in rows:
            reader.feed(zip(part["seq"].tolist(), part["kind"].tolist(), part["label"].tolist(), strict=True))
        found = reader.taken()
        self.state.update((pickle.dumps(reader),))
        if self.timeout_ms is not None:
            for t in list(self.handle.listTimers()):
                self.handle.deleteTimer(t)
            self.handle.registerTimer(timerValues.getCurrentProcessingTimeInMs() + self.timeout_ms)
        yield self._frame(key[0], found)

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:
        reader = self._load()
        reader.end()
        found = reader.taken()
        self.state.clear()
        yield self._frame(key[0], found)

    def close(self) -> None:
        pass


def stream_match(tags: DataFrame, p: Pattern, timeout_ms: int | None = None) -> DataFrame:
    """A streaming DataFrame of answers; append mode. Needs the RocksDB state provider (see ``replay``)."""
    if any(n.where is not None for n in p.nodes):
        raise ValueError("tags carry no values; predicates need the batch engines")
    schema = ", ".join(["doc_id long", *(f"`{n.name}` {'string' if n.role == GROUP else 'long'}" for n in p.returned)])
    return tags.groupBy("doc_id").transformWithStateInPandas(_Processor(p, timeout_ms), schema, "append", "ProcessingTime" if timeout_ms is not None else "None")


def file_stream(df: DataFrame, files: int) -> DataFrame:
    """``df`` written as ``files`` files and read back as a stream, one file at a time."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/streams/{uuid.uuid4().hex}"
    df.repartition(files).write.parquet(path)
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(path)


def replay(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over all that is there now and returns the rows it put out."""
    spark = stream.sparkSession
    base = f"{shared_dir(spark)}/streams/{uuid.uuid4().hex}"
    before = spark.conf.get(_PROVIDER)
    spark.conf.set(_PROVIDER, _ROCKS)
    try:
        writer = stream.writeStream.option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).outputMode(mode)
        if mode == "append":
            writer.format("parquet").option("path", f"{base}/out").start().awaitTermination()
            return spark.read.schema(stream.schema).parquet(f"{base}/out")
        name = f"replay_{uuid.uuid4().hex}"
        writer.format("memory").queryName(name).start().awaitTermination()
        return spark.table(name)
    finally:
        spark.conf.set(_PROVIDER, before)


def tumbling_counts(events: DataFrame, width: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", "1 day").groupBy(F.window("ts", width), "event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total")).select(F.col("window.start").alias("start"), "event_type", "n", "total")


def sliding_counts(events: DataFrame, width: str = "2 days", slide: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", "1 day").groupBy(F.window("ts", width, slide), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def session_counts(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    return events.withWatermark("ts", "1 day").groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("session_window.start").alias("start"), "n")


def event_stream(spark: SparkSession, sf_dir: str, files: int = 4) -> DataFrame:
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    return file_stream(events.select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value"), files)


def once(tags: DataFrame, delay: str = "1 day") -> DataFrame:
    """A stream of (key columns, ts) without repeats that come within ``delay``; what is later than the watermark is dropped."""
    keys = [c for c in tags.columns if c != "ts"]
    return tags.withWatermark("ts", delay).dropDuplicatesWithinWatermark(keys)


def enriched(events: DataFrame, static: DataFrame, key: str) -> DataFrame:
    """Stream-static join: every micro-batch meets the table as it is then."""
    return events.join(static, key)


def to_tables(stream: DataFrame, path: str, fmt: str = "parquet") -> None:
    """foreachBatch sink: each micro-batch is written under its number, in overwrite mode, so a batch that runs again after a failure replaces
    what it had written."""

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").format(fmt).save(f"{path}/batch={number}")

    spark = stream.sparkSession
    base = f"{shared_dir(spark)}/streams/{uuid.uuid4().hex}"
    stream.writeStream.foreachBatch(put).option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).start().awaitTermination()


def through_batches(stream: DataFrame, fmt: str = "parquet") -> DataFrame:
    """What ``to_tables`` has written, read back."""
    spark = stream.sparkSession
    path = f"{shared_dir(spark)}/streams/{uuid.uuid4().hex}/out"
    to_tables(stream, path, fmt)
    return spark.read.schema(stream.schema).format(fmt).load(f"{path}/batch=*")
