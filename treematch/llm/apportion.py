"""Mixing sources to target weights by Sainte-Lague quotas over equal-token blocks.

1. Targets: the mix has as many words as the input. Each source's share follows its weight; no source
   may be used more than ``max_epochs`` times, what that leaves over is shared anew by weight.
2. Every source is dealt to shards by a hash of the id, so that a hot source is many shards.
3. The mix is ``total / block`` equal blocks. Seats go to the highest quotients votes / (2 s + 1): first
   among sources (votes: targets), then among each source's shards (votes: words there).
4. In a shard, documents stand in a seeded order as a ring of words. Its quota is taken as whole rounds
   plus an arc of blocks from a seeded start; a document's share is its overlap with the arc.

Only one line per shard (about ``shard_words`` words each) and one per source reach the driver.

Defined results: null text has size 0 and takes 0; a null source is a source of its own, the last;
repeated rows are separate documents; an empty table gives no rows.
"""

from __future__ import annotations

import math
from collections.abc import Sequence

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from treematch.llm.common import WORD_SQL, materialize

MAX_EPOCHS = 3
BLOCK = 16
SHARD_WORDS = 1 << 20
MAX_SHARDS = 4_000_000


def targets(sizes: Sequence[int], weights: Sequence[float], max_epochs: float = MAX_EPOCHS) -> np.ndarray:
    """Shares of the total by weight, none above ``max_epochs`` times its source's size."""
    size, weight = np.asarray(sizes, float), np.asarray(weights, float)
    cap, out = size * max_epochs, np.zeros(len(size))
    open_, left = np.ones(len(size), bool), size.sum()
    while open_.any():
        share = left * weight / weight[open_].sum()
        full = open_ & (share > cap)
        if not full.any():
            out[open_] = share[open_]
            break
        out[full] = cap[full]
        left -= cap[full].sum()
        open_ &= ~full
    return out


def sainte_lague(votes: Sequence[float], seats: int, most: Sequence[int] | None = None) -> np.ndarray:
    """Seats by the highest quotients votes / 1, / 3, / 5 ...; ties go to the earlier entry. ``most``
    bounds each entry. All quotients above a divisor are granted at once; only the last few, which a bisection leaves open, are
    granted one by one, so the work doesn't grow with the number of seats."""
    v = np.asarray(votes, float)
    top = np.full(len(v), np.inf) if most is None else np.asarray(most, float)
    top = np.where(v > 0, top, 0)
    seats = int(min(seats, top.sum()))
    if seats <= 0:
        return np.zeros(len(v), np.int64)

    def granted(quotient: float) -> np.ndarray:  # how many quotients of each entry exceed the divisor
        return np.minimum(np.maximum(np.ceil((v / quotient - 1) / 2), 0), top)

    low, high = 0.0, float(v.max()) * 2
    for _ in range(200):
        mid = (low + high) / 2
        if mid in (low, high) or mid == 0:
            break
        if granted(mid).sum() > seats:
            low = mid
        else:
            high = mid
    got = granted(high).astype(np.int64)
    while (missing := seats - int(got.sum())) > 0:
        quotient = np.where(got < top, v / (2 * got + 1), -1)
        got[np.lexsort((np.arange(len(v)), -quotient))[: min(missing, int((quotient == quotient.max()).sum()))]] += 1
    return got


def _size() -> Column:
    return F.coalesce(F.regexp_count(F.col("text"), F.lit(WORD_SQL)), F.lit(0)).cast("long")


def _hash(seed: int) -> Column:
    return F.xxhash64(F.lit(seed), F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.col("text"))


def sized(docs: DataFrame, seed: int) -> DataFrame:
    """Every row's doc_id, source, size (words of the whole text) and its seeded hash. The hash takes the text in, so rows that repeat
    an id, or have none, are spread and ordered as well."""
    return docs.select("doc_id", "source", _size().alias("size"), _hash(seed).alias("__tm_h"))


def _plan(rows: DataFrame, block: int, max_epochs: int, shard_words: int) -> tuple[DataFrame, DataFrame]:
    """One line per source (its size, target, shards) and one per shard (its words and quota)."""
    spark = rows.sparkSession
    per_source = rows.groupBy("source").agg(F.sum("size").alias("size")).collect()  # one line per source
    per_source.sort(key=lambda r: (r["source"] is None, r["source"] or ""))
    sizes = [r["size"] for r in per_source]
    weights = [k % 3 + 1 for k in range(len(sizes))]
    goal = targets(sizes, weights, max_epochs) if sizes else np.zeros(0)
    shards = [max(1, math.ceil(n / shard_words)) for n in sizes]
    if sum(shards) > MAX_SHARDS:
        raise ValueError(f"{sum(shards)} shards; raise shard_words")
    sources = spark.createDataFrame(
        [(k, r["source"], int(n), float(t), s) for k, (r, n, t, s) in enumerate(zip(per_source, sizes, goal, shards, strict=True))],
        "__tm_src int, __tm_source string, __tm_source_size long, __tm_target double, __tm_shards int",
    )
    held = _dealt(rows, sources).groupBy("__tm_src", "__tm_shard").agg(F.sum("size").alias("n")).orderBy("__tm_src", "__tm_shard").collect()
    quota = _quotas(held, goal, block, max_epochs)
    quotas = spark.createDataFrame(
        [(int(r["__tm_src"]), int(r["__tm_shard"]), int(r["n"]), int(q)) for r, q in zip(held, quota, strict=True)],
        "__tm_src int, __tm_shard int, __tm_ring long, __tm_quota long",
    )
    return sources, quotas


def _dealt(rows: DataFrame, sources: DataFrame) -> DataFrame:
    met = rows.join(sources, rows["source"].eqNullSafe(F.col("__tm_source")))
    return met.withColumn("__tm_shard", F.pmod("__tm_h", F.col("__tm_shards")).cast("int"))


def _placed(rows: DataFrame, size: str, plan: tuple[DataFrame, DataFrame], seed: int, block: int) -> DataFrame:
    """``rows`` (source, ``size``, __tm_h and whatever else they hold) with __tm_copies and __tm_arcs."""
    sources, quotas = plan
    ring = Window.partitionBy("__tm_src", "__tm_shard").orderBy("__tm_h", size)
    n = F.col(size)
    placed = _dealt(rows, sources).join(quotas, ["__tm_src", "__tm_shard"]).select(
        "*",
        (F.sum(size).over(ring.rowsBetween(Window.unboundedPreceding, 0)) - n).alias("__tm_at"),
        F.when(F.col("__tm_ring") > 0, F.floor(F.col("__tm_quota") / F.col("__tm_ring"))).otherwise(0).cast("long").alias("__tm_copies"),
        F.when(
            F.col("__tm_ring") > 0,
            F.pmod(F.xxhash64(F.lit(seed), "__tm_src", "__tm_shard"), F.greatest(F.lit(1), F.floor(F.col("__tm_ring") / block))) * block,
        ).otherwise(0).cast("long").alias("__tm_from"),
    )
    arc = F.col("__tm_quota") - F.col("__tm_copies") * F.col("__tm_ring")
    begin, end = F.col("__tm_from"), F.col("__tm_from") + arc

    def part(shift):  # the arc, and the arc one round earlier, cut to the document's place
        a = F.greatest(F.lit(0), begin - shift - F.col("__tm_at"))
        b = F.least(n, end - shift - F.col("__tm_at"))
        return F.struct(a.cast("long").alias("a"), F.greatest(a, b).cast("long").alias("b"))

    return placed.withColumn("__tm_arcs", F.filter(F.array(part(F.lit(0)), part(F.col("__tm_ring"))), lambda p: p["b"] > p["a"]))


def mix(docs: DataFrame, seed: int = 7, block: int = BLOCK, max_epochs: int = MAX_EPOCHS, shard_words: int = SHARD_WORDS) -> DataFrame:
    """doc_id, source, size, source_size, target, taken, copies and the arcs (from, to) in words that
    the mix takes of each document beyond its whole copies: two at most, since a ring may close inside one."""
    rows = materialize(sized(docs, seed), "mix-sizes")
    arcs = _placed(rows, "size", _plan(rows, block, max_epochs, shard_words), seed, block)
    cut = F.aggregate("__tm_arcs", F.lit(0).cast("long"), lambda n, p: n + p["b"] - p["a"])
    return arcs.select(
        "doc_id", "source", "size", F.col("__tm_source_size").alias("source_size"), F.col("__tm_target").alias("target"),
        (F.col("__tm_copies") * F.col("size") + cut).cast("long").alias("taken"), F.col("__tm_copies").alias("copies"), F.col("__tm_arcs").alias("arcs"),
    )


def _quotas(held: list, goal: np.ndarray, block: int, max_epochs: int) -> np.ndarray:
    """Words to take from each shard, in whole blocks (a full ring counts as whole as well)."""
    src = np.array([r["__tm_src"] for r in held], np.int64)
    n = np.array([r["n"] for r in held], np.int64)
    out = np.zeros(len(held), np.int64)
    if not len(held):
        return out
    seats = sainte_lague(goal, int(round(goal.sum() / block)))
    edges = np.searchsorted(src, np.arange(len(goal) + 1))
    for k in range(len(goal)):
        part = slice(edges[k], edges[k + 1])
        most = -(-n[part] * max_epochs // block)
        out[part] = np.minimum(sainte_lague(n[part], int(seats[k]), most) * block, n[part] * max_epochs)
    return out


def apply_mix(docs: DataFrame, seed: int = 7, block: int = BLOCK, max_epochs: int = MAX_EPOCHS, shard_words: int = SHARD_WORDS) -> DataFrame:
    """``docs`` as the mix takes them: whole copies as rows of their own, arcs as rows cut at word
    bounds (its words joined by single spaces). The rows themselves go round the rings, so each has its own share,
    also where rows repeat an id or have none; what the mix takes of each source is what ``mix`` reports."""
    plan = _plan(materialize(sized(docs, seed), "mix-sizes"), block, max_epochs, shard_words)
    placed = _placed(docs.withColumns({"__tm_n": _size(), "__tm_h": _hash(seed)}), "__tm_n", plan, seed, block)
    whole = F.array_repeat(F.struct(F.lit(0).cast("long").alias("a"), F.col("__tm_n").alias("b")), F.col("__tm_copies").cast("int"))
    rows = placed.withColumn("__tm_piece", F.explode(F.concat(whole, "__tm_arcs")))
    cut = F.array_join(F.slice(F.regexp_extract_all("text", F.lit(f"({WORD_SQL})"), F.lit(1)), (F.col("__tm_piece.a") + 1).cast("int"), (F.col("__tm_piece.b") - F.col("__tm_piece.a")).cast("int")), " ")
    is_whole = F.col("__tm_piece.b") - F.col("__tm_piece.a") == F.col("__tm_n")
    text = F.when(is_whole, F.col("text")).otherwise(cut)
    shown = {"text": text} | ({"n_chars": F.when(is_whole, F.col("n_chars")).otherwise(F.length(cut).cast("long"))} if "n_chars" in docs.columns else {})
    return rows.select(*(shown[c].alias(c) if c in shown else F.col(c) for c in docs.columns))
