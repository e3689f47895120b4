"""Token ids in directly addressable codes: any token is read without decoding a block.

An id is split into 8-bit chunks, lowest first. Level k holds the k-th chunk of all ids that have one, a
bitmap tells which of them continue, and a rank directory counts the continuing ones before every 512th
place; so the place of an id's next chunk is one directory entry plus the set bits of a few bytes.

File format (one Parquet row per block, written by Spark in ascending id order; a block has whole documents):
``block`` is the magic ``DAC1``, a little-endian header (documents, tokens, levels), the documents' ends as u64, then for each level its length as u64,
its chunks, its bitmap and its directory (u32, relative to the block).

Defined results: a null or empty text gives the end id alone; rows that repeat an id stand together in any
order among themselves; null ids come first; an empty table gives no rows and no blocks."""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from treematch.llm.common import shared_dir, slices
from treematch.llm.encoding import word_encoder

STEP = 512
BLOCK_TOKENS = 1 << 19
_HEADER = struct.Struct("<4sQQB")
_BITS = np.array([bin(i).count("1") for i in range(256)], np.uint16)


def encode_block(ids: np.ndarray, ends: np.ndarray) -> bytes:
    """``ids`` of several documents, ``ends`` their ends (exclusive)."""
    levels, rest = [], np.asarray(ids, np.uint32)
    while len(rest) or not levels:
        more = rest > 0xFF
        bitmap = np.packbits(more, bitorder="little")
        before = np.concatenate([[0], np.cumsum(more, dtype=np.int64)])[:-1:STEP] if len(rest) else np.zeros(0)
        levels.append(struct.pack("<Q", len(rest)) + (rest & 0xFF).astype(np.uint8).tobytes() + bitmap.tobytes() + before.astype("<u4").tobytes())
        rest = rest[more] >> 8
        if not len(rest):
            break
    return _HEADER.pack(b"DAC1", len(ends), len(ids), len(levels)) + np.asarray(ends, "<u8").tobytes() + b"".join(levels)


class Block:
    """Reads a block: single tokens, ranges, documents."""

    def __init__(self, blob: bytes):
        magic, docs, self.n_tokens, n_levels = _HEADER.unpack_from(blob)
        if magic != b"DAC1":
            raise ValueError("not a block of this format")
        at = _HEADER.size
        self.ends = np.frombuffer(blob, "<u8", docs, at)
        at += 8 * docs
        self.levels = []
        for _ in range(n_levels):
            (n,) = struct.unpack_from("<Q", blob, at)
            at += 8
            chunks = np.frombuffer(blob, np.uint8, n, at)
            bitmap = np.frombuffer(blob, np.uint8, -(-n // 8), at + n)
            marks = np.frombuffer(blob, "<u4", -(-n // STEP), at + n + len(bitmap))
            at += n + len(bitmap) + 4 * len(marks)
            self.levels.append((chunks, bitmap, marks))

    def __getitem__(self, i: int) -> int:
        """Token ``i`` of the block, by one rank per level."""
        if not 0 <= i < self.n_tokens:
            raise IndexError(i)
        value = 0
        for k, (chunks, bitmap, marks) in enumerate(self.levels):
            value |= int(chunks[i]) << (8 * k)
            if not bitmap[i >> 3] >> (i & 7) & 1:
                break
            first = i // STEP * STEP
            inside = bitmap[first >> 3 : i >> 3]
            i = int(marks[i // STEP]) + int(_BITS[inside].sum()) + bin(int(bitmap[i >> 3]) & ((1 << (i & 7)) - 1)).count("1")
        return value

    def all(self) -> np.ndarray:
        value = np.zeros(0, np.uint32)
        for chunks, bitmap, _ in reversed(self.levels):
            level = chunks.astype(np.uint32)
            if len(value):
                level[np.unpackbits(bitmap, count=len(chunks), bitorder="little").view(bool)] |= value << 8
            value = level
        return value

    def _rank(self, level: int, i: int) -> int:
        """Continuing ids of a level before place ``i``: a directory entry and the set bits of at most ``STEP`` / 8 bytes."""
        _, bitmap, marks = self.levels[level]
        if not len(marks):
            return 0
        first = min(i // STEP, len(marks) - 1)
        inside = bitmap[first * STEP >> 3 : i >> 3]
        tail = bin(int(bitmap[i >> 3]) & ((1 << (i & 7)) - 1)).count("1") if i & 7 else 0
        return int(marks[first]) + int(_BITS[inside].sum()) + tail

    def range(self, a: int, b: int) -> np.ndarray:
        """Tokens ``a`` to ``b`` (exclusive): on every level the ids that go on lie together, from the rank of the first to that of the last;
        nothing else is read."""
        if not 0 <= a <= b <= self.n_tokens:
            raise IndexError((a, b))
        spans = []
        for level in range(len(self.levels)):
            spans.append((a, b))
            a, b = self._rank(level, a), self._rank(level, b)
            if a == b:
                break
        value = np.zeros(0, np.uint32)
        for (chunks, bitmap, _), (a, b) in zip(reversed(self.levels[: len(spans)]), reversed(spans), strict=True):
            level = chunks[a:b].astype(np.uint32)
            if len(value):
                more = np.unpackbits(bitmap[a >> 3 : -(-b // 8)], bitorder="little")[a & 7 : (a & 7) + b - a].view(bool)
                level[more] |= value << 8
            value = level
        return value

    def document(self, k: int) -> np.ndarray:
        return self.range(int(self.ends[k - 1]) if k else 0, int(self.ends[k]))


_BLOCKS = "part int, seq int, n_docs long, n_tokens long, doc_ids array<long>, block binary"


def _encode_partition(path: str, end_id: int, block_tokens: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, part, seq = word_encoder(path), TaskContext.get().partitionId(), 0
        tail = np.array([end_id], "<u4").tobytes()
        doc_ids, parts, ends, n = [], [], [], 0

        def block() -> pa.RecordBatch:
            ids = np.frombuffer(b"".join(parts), "<u4")
            row = [[part], [seq], [len(doc_ids)], [len(ids)], [doc_ids], [encode_block(ids, np.array(ends, np.uint64))]]
            kinds = [pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.binary()]
            return pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(row, kinds, strict=True)], ["part", "seq", "n_docs", "n_tokens", "doc_ids", "block"])

        for batch in slices(batches):
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                ids = encode(text) + tail
                doc_ids.append(doc_id)
                parts.append(ids)
                n += len(ids) // 4
                ends.append(n)
                if n >= block_tokens:
                    yield block()
                    doc_ids, parts, ends, n, seq = [], [], [], 0, seq + 1
        if doc_ids:
            yield block()

    return run


def write_tokens(docs: DataFrame, path: str, tokenizer: str, end_id: int = 2, block_tokens: int = BLOCK_TOKENS) -> None:
    """Encode ``docs`` (doc_id, text) and write the blocks to ``path``. A task's memory holds one block and one Arrow batch. The text's hash
    is the second part of the order, so rows that share an id, or have none, may lie in several ranges."""
    cut = ["doc_id", "__tm_h"]
    ordered = docs.select(F.col("doc_id").cast("long"), "text", F.xxhash64("text").alias("__tm_h")).repartitionByRange(*cut).sortWithinPartitions(*cut)
    ordered.select("doc_id", "text").mapInArrow(_encode_partition(tokenizer, end_id, block_tokens), _BLOCKS).write.parquet(path)


def _decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for row in batch.to_pylist():
            block = Block(row["block"])
            data, begin = block.all().astype("<u4"), 0
            crcs, counts = [], []
            for end in block.ends.tolist():
                crcs.append(zlib.crc32(data[begin:end].tobytes()))
                counts.append(end - begin)
                begin = end
            n = len(counts)
            first = np.cumsum([0, *counts[:-1]]) if n else np.zeros(0)
            yield pa.RecordBatch.from_arrays(
                [pa.array([row["part"]] * n, pa.int32()), pa.array([row["seq"]] * n, pa.int32()), pa.array(row["doc_ids"], pa.int64()), pa.array(first, pa.int64()), pa.array(counts, pa.int64()), pa.array(crcs, pa.int64())],
                ["part", "seq", "doc_id", "local", "n_tokens", "ids_crc32"],
            )


def read_tokens(spark: SparkSession, path: str) -> DataFrame:
    """Per document of the files at ``path``: doc_id, start, n_tokens, ids_crc32. One line per block is summed up in order:
    first within its file, then over the files' totals."""
    blocks = spark.read.schema(_BLOCKS).parquet(path)
    in_part = Window.partitionBy("part").orderBy("seq")
    of_block = blocks.select("part", "seq", (F.sum("n_tokens").over(in_part) - F.col("n_tokens")).alias("in_part"))
    totals = sorted((r["part"], r["n"]) for r in blocks.groupBy("part").agg(F.sum("n_tokens").alias("n")).collect())  # one line per file
    begins, n = [], 0
    for part, tokens in totals:
        begins.append((part, n))
        n += tokens
    of_part = spark.createDataFrame(begins, "part int, of_part long")
    docs = blocks.select("part", "seq", "doc_ids", "block").mapInArrow(_decode, "part int, seq int, doc_id long, local long, n_tokens long, ids_crc32 long")
    return docs.join(of_block.join(of_part, "part"), ["part", "seq"]).select(
        "doc_id", (F.col("of_part") + F.col("in_part") + F.col("local")).alias("start"), "n_tokens", "ids_crc32"
    )


def round_trip(docs: DataFrame, tokenizer: str, end_id: int = 2) -> DataFrame:
    import uuid

    spark = docs.sparkSession
    path = f"{shared_dir(spark)}/tables/tokens-{uuid.uuid4().hex}"
    write_tokens(docs, path, tokenizer, end_id)
    return read_tokens(spark, path)


__all__ = ["Block", "encode_block", "read_tokens", "round_trip", "write_tokens"]
