"""Quality classifier: regularised quadratic discriminant over transformed document statistics.

Each text gives a few counts, brought near to normal by logs and square roots. From the labelled rows, per class: number, sum
and products of the statistics (added up over all labelled rows, not sampled). Class covariances are shrunk towards
the pooled one and that towards a multiple of the identity; Cholesky factors are computed once. A score is the logistic of the
difference of the classes' log densities (log determinant and Mahalanobis distance) with their log shares,
tempered by ``SCALE`` and the number of statistics so that it is not all 0 or 1.

Defined results: null and empty texts are scored by their statistics (all zero); rows that repeat an id are separate rows, each
labelled; where labels repeat an id, its greatest label counts; without labels of both classes the score is the labelled
share of class 1 (0.5 without any); an empty table gives no rows."""

from __future__ import annotations

import math
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from treematch.llm.common import materialize, slices, words_of

THRESHOLD = 0.3
SHRINK_CLASS = 0.5
SHRINK_POOLED = 0.05
SCALE = 2.0
_UPPER = re.compile(r"[A-ZÀ-ÖØ-Þ]")
_DIGIT = re.compile(r"[0-9]")
_SYMBOL = re.compile(r"[#*$%&|<>@~^_=+{}\[\]\\/]")
_STOP = re.compile(r"[.!?]")
_DOUBLE = re.compile(r"([^\w\s])\1")

STATISTICS = (
    "length", "word_length", "symbols", "upper", "digits", "stops", "doubled_marks", "distinct", "adjacent", "top_share", "line_length", "repeated_lines", "other_marks", "wide",
)


def statistics(text: str | None) -> list[float]:
    text = text or ""
    words, n = words_of(text), len(text)
    if not words:
        return [0.0] * len(STATISTICS)
    k = len(words)
    counts: dict[str, int] = {}
    for w in words:
        counts[w] = counts.get(w, 0) + 1
    lines = [x for x in text.split("\n") if x.strip()]
    share = lambda m, of=n: math.sqrt(m / of)
    found = lambda p: len(p.findall(text))
    marks = n - sum(map(len, words))
    return [
        math.log1p(k), math.log(sum(map(len, words)) / k), share(found(_SYMBOL)), share(found(_UPPER)), share(found(_DIGIT)), share(found(_STOP), k), share(found(_DOUBLE), k),
        math.log(len(counts)) / math.log(k) if k > 1 else 1.0, share(sum(a == b for a, b in zip(words, words[1:], strict=False)), k), share(max(counts.values()), k), math.log1p(k / max(1, len(lines))),
        share(len(lines) - len(set(lines)), max(1, len(lines))), share(marks), share(n - len(text.encode("ascii", "ignore"))),
    ]


_SCHEMA = "doc_id long, held_out boolean, x array<double>"


def _measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches):
        x = pa.array([statistics(t) for t in batch.column(2).to_pylist()], pa.list_(pa.float64()))
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), x], ["doc_id", "held_out", "x"])


@dataclass(frozen=True)
class Model:
    """Per class: log share, mean, inverse Cholesky factor of the covariance, log determinant."""

    share: float
    parts: tuple[tuple[float, np.ndarray, np.ndarray, float], ...]
    width: np.ndarray

    def score(self, x: np.ndarray) -> np.ndarray:
        if len(self.parts) < 2:
            return np.full(len(x), self.share)
        logs = []
        for log_share, mean, inverse, log_det in self.parts:
            z = ((x / self.width) - mean) @ inverse.T
            logs.append(log_share - 0.5 * (log_det + (z * z).sum(axis=1)))
        return 1 / (1 + np.exp(-np.clip((logs[1] - logs[0]) / SCALE, -30, 30)))


def fit(moments: dict[int, tuple[int, np.ndarray, np.ndarray]], shrink_class: float = SHRINK_CLASS, shrink_pooled: float = SHRINK_POOLED) -> Model:
    """``moments``: class to (number, sums, sums of products)."""
    total = sum(m[0] for m in moments.values())
    share = moments[1][0] / total if 1 in moments and total else 0.0 if total else 0.5
    d = len(STATISTICS)
    if len(moments) < 2:
        return Model(share, (), np.ones(d))
    mean_all = sum(m[1] for m in moments.values()) / total
    var_all = np.diag(sum(m[2] for m in moments.values())) / total - mean_all**2
    width = np.sqrt(np.maximum(var_all, 1e-6))
    means, covs = {}, {}
    for c, (n, s, p) in moments.items():
        means[c] = s / n / width
        covs[c] = p / n / np.outer(width, width) - np.outer(means[c], means[c])
    pooled = sum(moments[c][0] * covs[c] for c in moments) / total
    pooled = (1 - shrink_pooled) * pooled + shrink_pooled * np.trace(pooled) / d * np.eye(d)
    parts = []
    for c in (0, 1):
        cov = (1 - shrink_class) * covs[c] + shrink_class * pooled + 1e-6 * np.eye(d)
        factor = np.linalg.cholesky((cov + cov.T) / 2)
        parts.append((math.log(moments[c][0] / total), means[c], np.linalg.inv(factor), 2 * float(np.log(np.diag(factor)).sum())))
    return Model(share, tuple(parts), width)


def _add_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Per task: number, sums and products of each class, one line each."""
    d, sums = len(STATISTICS), {}
    for batch in batches:
        label = batch.column(0).to_numpy(zero_copy_only=False)
        x = np.array(batch.column(1).to_pylist(), float).reshape(-1, d)
        for c in np.unique(label).tolist():
            one = np.hstack([np.ones((int((label == c).sum()), 1)), x[label == c]])
            sums[c] = sums.get(c, 0) + one.T @ one
    yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int32()), pa.array([m.ravel().tolist() for m in sums.values()], pa.list_(pa.float64()))], ["label", "m"])


def score(docs: DataFrame, labels: DataFrame, held_out: Column) -> DataFrame:
    """doc_id, held_out, score, predicted for every row of ``docs``; rows with ``held_out`` are never learned from."""
    measured = docs.select(F.col("doc_id").cast("long"), held_out.alias("held_out"), "text").mapInArrow(_measure, _SCHEMA)
    rows = materialize(measured, "statistics")
    known = labels.where("quality in (0, 1)").groupBy(F.col("doc_id").alias("__tm_id")).agg(F.max("quality").cast("int").alias("label"))
    learned = rows.where("not held_out").join(known, F.col("doc_id") == F.col("__tm_id")).select("label", "x")
    d = len(STATISTICS) + 1
    sums: dict[int, np.ndarray] = {}
    # Tasks' lines are added up on the executors; one line per class and cell comes back.
    cells = learned.mapInArrow(_add_up, "label int, m array<double>").select("label", F.posexplode("m").alias("cell", "x"))
    for row in cells.groupBy("label", "cell").agg(F.sum("x").alias("x")).collect():
        sums.setdefault(row["label"], np.zeros(d * d))[row["cell"]] = row["x"]
    sums = {c: m.reshape(d, d) for c, m in sums.items()}
    model = fit({c: (int(m[0, 0]), m[0, 1:], m[1:, 1:]) for c, m in sums.items()})

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = np.array(batch.column(2).to_pylist(), float).reshape(-1, len(STATISTICS))
            s = model.score(x)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(s), pa.array((s >= THRESHOLD).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])

    return rows.mapInArrow(apply, "doc_id long, held_out boolean, score double, predicted int")
