"""Answers from one pass over each document, for patterns whose nodes all return by mandatory child and descendant edges.

Documents are dealt out and sorted once; nothing is joined. A block of whole documents goes through the pattern from the leaves up: the nodes below one
node are a range of the members of the next query node, in document order for a descendant edge and by parent for a child edge, so membership and the
number of answers follow from the ends of ranges. Answers are then listed by number, a bounded part at a time, without lists for inner query nodes.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treematch.operators.members import local_test, scan
from treematch.plans.pattern import CHILD, DESCENDANT, RETURN, Node, Pattern

BLOCK = 200_000  # nodes, or one document if it has more
LISTED = 100_000  # answers at a time
COLUMNS = ("doc_id", "node_id", "parent_id", "left_pos", "right_pos", "fits")
MOST_NODES = 62  # bits of a long


def takes(nodes: DataFrame, p: Pattern) -> bool:
    """Whether this form gives all answers of the pattern over such nodes."""
    plain = all(q.role == RETURN and not q.optional and q.formula is None and (q is p.root or q.axis in (CHILD, DESCENDANT)) for q in p.nodes)
    return plain and 1 < len(p.nodes) <= MOST_NODES and {"left_pos", "right_pos"} <= set(nodes.columns)


class Block:
    """Whole documents as arrays, sorted by document and position."""

    def __init__(self, doc, node, parent, left, right, fits):
        self.doc, self.node, self.parent, self.left, self.right, self.fits = doc, node, parent, left, right, fits
        self.place = np.concatenate([[0], np.cumsum(doc[1:] != doc[:-1])]) if len(doc) else np.zeros(0, np.int64)

    def part(self, a: int, b: int) -> Block:
        return Block(*(x[a:b] for x in (self.doc, self.node, self.parent, self.left, self.right, self.fits)))

    def keyed(self) -> bool:
        """Keys over documents and numbers within them, unless they would not be whole numbers of 64 bits."""
        least, most = min(self.left.min(), self.node.min(), self.parent.min()), max(self.right.max(), self.node.max(), self.parent.max())
        span, docs = int(most) - int(least) + 1, int(self.place[-1]) + 1
        if docs > 1 and span * docs >= 2**62:
            return False
        base = self.place * span - least if docs > 1 else np.zeros(len(self.doc), np.int64)
        self.node_key, self.parent_key, self.left_key, self.right_key = (base + x for x in (self.node, self.parent, self.left, self.right))
        return True


class Found:
    """Members of one query node and the answers below each: ``starts[k]`` is the number of the first answer of member k."""

    def __init__(self, b: Block, q: Node, bit: dict[str, int]):
        self.q, rows = q, np.flatnonzero(b.fits & (1 << bit[q.name]))
        self.below = [Found(b, c, bit) for c in q.children]
        ranges, keep = [], np.ones(len(rows), bool)
        for f in self.below:
            if f.q.axis == CHILD:
                keys = b.parent_key[f.rows]
                at = b.node_key[rows]
                lo, hi = np.searchsorted(keys, at, "left"), np.searchsorted(keys, at, "right")
            else:
                keys = b.left_key[f.rows]
                lo, hi = np.searchsorted(keys, b.left_key[rows], "right"), np.searchsorted(keys, b.right_key[rows], "left")
            keep &= hi > lo
            ranges.append((lo, hi))
        order = np.flatnonzero(keep)
        if q.axis == CHILD:
            order = order[np.argsort(b.parent_key[rows[order]], kind="stable")]
        self.rows = rows[order]
        self.first, self.counts = [], []
        total = np.ones(len(order), np.int64)
        for f, (lo, hi) in zip(self.below, ranges, strict=True):
            first = f.starts[lo[order]]
            self.first.append(first)
            self.counts.append(f.starts[hi[order]] - first)
            total = total * self.counts[-1]
        self.starts = np.concatenate([[0], np.cumsum(total)])

    def list(self, numbers: np.ndarray, out: dict[str, np.ndarray]) -> None:
        """Rows of the answers of these numbers, by query node."""
        if not self.below:
            out[self.q.name] = self.rows[numbers]
            return
        k = np.searchsorted(self.starts, numbers, "right") - 1
        out[self.q.name] = self.rows[k]
        rest = numbers - self.starts[k]
        for i, f in enumerate(self.below):
            if i + 1 == len(self.below):
                f.list(self.first[i][k] + rest, out)
            else:
                rest, at = np.divmod(rest, self.counts[i][k])
                f.list(self.first[i][k] + at, out)


def listed(b: Block, p: Pattern) -> Iterator[list[np.ndarray]]:
    """The document and a node of every query node, in parts."""
    if not len(b.doc):
        return
    if not b.keyed():
        half = np.searchsorted(b.place, b.place[-1] // 2, "right")
        yield from listed(b.part(0, half), p)
        yield from listed(b.part(half, len(b.doc)), p)
        return
    root = Found(b, p.root, {q.name: k for k, q in enumerate(p.nodes)})
    n = int(root.starts[-1])
    for a in range(0, n, LISTED):
        out: dict[str, np.ndarray] = {}
        root.list(np.arange(a, min(a + LISTED, n)), out)
        yield [b.doc[out[p.root.name]], *(b.node[out[q.name]] for q in p.returned)]


def blocks(batches: Iterator[list[np.ndarray]]) -> Iterator[Block]:
    """Arrays of ``COLUMNS``, sorted by document, cut between documents."""
    held: list[list[np.ndarray]] = []
    n = 0
    for columns in batches:
        doc = columns[0]
        if not len(doc):
            continue
        last = int(np.searchsorted(doc, doc[-1], "left"))  # where the last document begins in this batch
        if n + last >= BLOCK and (last or held and held[-1][0][-1] != doc[0]):
            yield Block(*map(np.concatenate, zip(*held, [c[:last] for c in columns], strict=True)))
            held, n, columns = [], 0, [c[last:] for c in columns]
        held.append(columns)
        n += len(columns[0])
    if held:
        yield Block(*map(np.concatenate, zip(*held, strict=True)))


def one_pass(nodes: DataFrame, p: Pattern) -> DataFrame:
    """doc_id and a column per query node, for patterns that ``takes`` allows."""
    # Predicates are asked here; a bit for each query node says where its test holds.
    fits = reduce(lambda a, b: a.bitwiseOR(b), (F.when(local_test(q, p), F.lit(1 << k)).otherwise(F.lit(0)).cast("long") for k, q in enumerate(p.nodes)))
    narrow = scan(nodes, p).withColumn("fits", fits).where("fits <> 0 and doc_id is not null").withColumn("parent_id", F.coalesce("parent_id", F.lit(0))).select(*COLUMNS)
    names = ["doc_id", *(q.name for q in p.returned)]

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in blocks([f[c].to_numpy() for c in COLUMNS] for f in frames):
            for columns in listed(b, p):
                yield pd.DataFrame(dict(zip(names, columns, strict=True)), copy=False)

    schema = ", ".join(f"`{name}` long" for name in names)
    return narrow.repartition("doc_id").sortWithinPartitions("doc_id", "left_pos").mapInPandas(run, schema)
