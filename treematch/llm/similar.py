"""Near duplicates of a corpus: SimHash groups, checked by the similarity of word shingles. Texts link when the Jaccard similarity of their
sets of ``SHINGLE`` words is ``LEAST`` or more; of the documents that links connect, the one with the least id stays.

* First come the groups of vantage.py: fingerprints of the same shingles, within its radius by vantage-point trees. Every member is
  checked on the whole sets against the first of its group.
* A pair at 0.8 may differ in more bits than any radius at which those trees still exclude anything (see README), so rows that
  also share a band of ``ROWS`` least hash values are candidates; with ``BANDS`` bands a pair at 0.8 is missed with probability
  (1 - 0.8^4)^20, some 3 in 100,000. Every row is checked against the first row of its bands, so a large group of near copies costs its
  size. Bands that still hold several components go through ``ROUNDS`` more: their last member is the head, then the first and
  the last of those that share a second band as well. Nothing lists all pairs of a band.
* What heads and bands leave out is found exactly: two texts that are alike share one of their rarest shingles (``prefix``), so rows of different
  components that share one there are compared in full. Pairs inside a component have nothing to add and aren't listed.
  Before sets are made, counts of shingles by their first byte bound what two texts have in common; pairs that can't be alike go.
* Sets are made for candidates only, and travel once a pair.

Decisions belong to rows: a row is its id and its text. Defined results: rows that repeat both are one row;
texts without words are alike; fewer words than a shingle are one shingle; null ids lose against any id; an empty table gives no rows."""

from __future__ import annotations

from collections.abc import Iterator
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from treematch.llm.common import byte_words, forget, join_lines, materialize, passing_tables, slices
from treematch.llm.vantage import RADIUS, SEED, components, links, majority

SHINGLE = 5
LEAST = Fraction(4, 5)
BANDS, ROWS = 20, 4
# Further rounds over bands that still hold several components: (distance of the band that is added, which member is the head).
ROUNDS = ((0, F.max), (1, F.min), (7, F.max))
COMMON = 2000  # shingles of over one in so many rows stand last in a text's order
CELLS = 256  # in which a text's shingles are counted
COUNTED = 2_000_000  # shingles that are counted together
_rng = np.random.default_rng(9)
_FACTORS = _rng.integers(1, 1 << 63, BANDS * ROWS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_TERMS = _rng.integers(0, 1 << 63, BANDS * ROWS, dtype=np.uint64)


def _hashes(text: str | None, shingle: int) -> np.ndarray:
    """The XXH64 values of the text's word shingles, repeats included."""
    from xxhash import xxh64_intdigest as digest

    words = byte_words(text)
    if not words:
        return np.zeros(0, np.uint64)
    n = max(1, len(words) - shingle + 1)
    return np.fromiter((digest(b" ".join(words[k : k + shingle]), SEED) for k in range(n)), np.uint64, n)


def shingles(text: str | None, shingle: int = SHINGLE) -> np.ndarray:
    """The distinct XXH64 values of the text's word shingles, ascending."""
    return np.unique(_hashes(text, shingle))


def bands(found: np.ndarray) -> np.ndarray:
    """One key per band."""
    from xxhash import xxh64_intdigest as digest

    least = np.full(BANDS * ROWS, ~np.uint64(0))
    for a in range(0, len(found), 4096):
        part = found[a : a + 4096]
        for k in range(BANDS * ROWS):
            least[k] = min(least[k], (part * _FACTORS[k] + _TERMS[k]).min())
    data = least.tobytes()
    return np.array([digest(data[8 * ROWS * b : 8 * ROWS * (b + 1)], b) for b in range(BANDS)], np.uint64).view(np.int64)


def alike(a: np.ndarray, b: np.ndarray, least: Fraction = LEAST) -> bool:
    if not len(a) or not len(b):
        return len(a) == len(b)
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both * least.denominator >= least.numerator * (len(a) + len(b) - both)


def cells(found: np.ndarray) -> bytes:
    """How many shingles have each first byte, in one byte each where that holds them, else in four."""
    n = np.bincount((found >> np.uint64(56)).astype(np.int64), minlength=CELLS)
    return (n.astype(np.uint8) if n.max() < 256 else n.astype(np.uint32)).tobytes()


def may_be_alike(a: bytes, b: bytes, na: int, nb: int, least: Fraction = LEAST) -> bool:
    """Whether texts of ``na`` and ``nb`` shingles can be alike: they have no more in common than the lesser counts of all cells together."""
    of_a, of_b = (np.frombuffer(x, np.uint8 if len(x) == CELLS else np.uint32) for x in (a, b))
    both = int(np.minimum(of_a, of_b).sum(dtype=np.int64))
    return both * least.denominator >= least.numerator * (na + nb - both)


def _node() -> Column:
    """A row's key: its id and its text."""
    return F.unhex(F.md5(F.concat(F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.lit(":"), F.coalesce("text", F.lit(""))).cast("binary")))


def prefix(found: np.ndarray, common: np.ndarray, least: Fraction = LEAST) -> np.ndarray:
    """The first shingles of a text in the order of all texts (those of ``common`` last, else ascending), so many that two texts that are alike
    share one: a text has at least the share ``least`` of its shingles in common with any that is like it."""
    late = np.isin(found, common, assume_unique=True)
    order = np.concatenate([found[~late], found[late]])
    return order[: len(found) + least.numerator * -len(found) // least.denominator + 1]


def _signatures(docs: DataFrame, shingle: int) -> DataFrame:
    """A row's size, bands, fingerprint and counts of shingles by cell. Rows without a node count shingles (``doc_id``) that several rows of a task have (``n``)."""

    def counted(some: list[np.ndarray]) -> pa.RecordBatch:
        what, n = np.unique(np.concatenate(some), return_counts=True)
        often = n > max(2, len(some) // (2 * COMMON))
        what, n = what[often].view(np.int64), n[often].astype(np.int32)
        return pa.RecordBatch.from_arrays([pa.nulls(len(n), pa.binary()), pa.array(what), pa.array(n), pa.nulls(len(n), pa.list_(pa.int64())), pa.nulls(len(n), pa.int64()), pa.nulls(len(n), pa.binary())], ["node", "doc_id", "n", "bands", "fp", "cells"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forget()
        some, waiting = [], 0
        for batch in slices(batches):
            sizes, keys, prints, counts = [], [], [], []
            for text in batch.column(2).to_pylist():
                every = _hashes(text, shingle)
                found = np.unique(every)
                some.append(found)
                waiting += len(found)
                sizes.append(len(found))
                keys.append(bands(found))
                prints.append(majority(every))
                counts.append(cells(found))
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array(sizes, pa.int32()), pa.array(keys, pa.list_(pa.int64())), pa.array(np.array(prints, np.uint64).view(np.int64)), pa.array(counts, pa.binary())],
                ["node", "doc_id", "n", "bands", "fp", "cells"],
            )
            if waiting > COUNTED:
                yield counted(some)
                some, waiting = [], 0
        if some:
            yield counted(some)

    rows = docs.select(_node().alias("node"), F.col("doc_id").cast("long").alias("doc_id"), "text")
    return rows.mapInArrow(run, "node binary, doc_id long, n int, bands array<long>, fp long, cells binary")


def _sets(docs: DataFrame, nodes: DataFrame, shingle: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forget()
        for batch in slices(batches):
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([shingles(t, shingle).tobytes() for t in batch.column(1).to_pylist()], pa.binary())], ["node", "found"])

    # Rows of equal nodes are in one place after the join, so texts move once and sets don't.
    rows = docs.select(_node().alias("node"), "text").join(nodes, "node", "left_semi").dropDuplicates(["node"]).select("node", "text")
    return rows.mapInArrow(run, "node binary, found binary")


def _verified(pairs: DataFrame, sets: DataFrame, least: Fraction) -> DataFrame:
    """The pairs (a, b) that are alike; sizes tell most of the others before any set moves."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            a, b = batch.column(2).to_pylist(), batch.column(3).to_pylist()
            hit = [alike(np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64), least) for x, y in zip(a, b, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], ["a", "b"]).filter(pa.array(hit, pa.bool_()))

    near = materialize(pairs.where(F.least("na", "nb") * least.denominator >= F.greatest("na", "nb") * least.numerator).select("a", "b").distinct(), "pairs")
    return _beside(near, sets, "found").select("a", "b", "fa", "fb").mapInArrow(run, "a binary, b binary")


def _beside(pairs: DataFrame, lines: DataFrame, column: str) -> DataFrame:
    """``pairs`` (a, b and others) with the ``column`` of both from ``lines``, which has one per node, as fa and fb."""
    with_a = pairs.join(lines.select(F.col("node").alias("a"), F.col(column).alias("fa")), "a")
    # Many rows may meet one head.
    heads = pairs.groupBy("b").agg(F.count(F.lit(1)).alias("__tm_rows")).join(lines.select(F.col("node").alias("b"), F.col(column).alias("fb")), "b")
    return join_lines(with_a, heads, "b", pairs.count())


def _possible(pairs: DataFrame, rows: DataFrame, least: Fraction) -> DataFrame:
    """Without the ``pairs`` (a, na, b, nb) whose counts by cell tell that they aren't alike: a few hundred bytes a pair instead of a set's thousands."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            hit = [may_be_alike(*line, least) for line in zip(*(batch.column(c).to_pylist() for c in ("fa", "fb", "na", "nb")), strict=True)]
            yield batch.select(["a", "b", "na", "nb"]).filter(pa.array(hit, pa.bool_()))

    lines = rows.select("node", "cells").dropDuplicates(["node"])
    return _beside(pairs, lines, "cells").select("a", "b", "na", "nb", "fa", "fb").mapInArrow(run, "a binary, b binary, na int, nb int")


def _grouped(rows: DataFrame, total: int, radius: int) -> DataFrame:
    """Candidates (a, na, b, nb): each row and the first row of its SimHash group."""
    points = materialize(rows.groupBy("fp").agg(F.min(F.struct("node", "n")).alias("head"), F.count(F.lit(1)).alias("rows")), "points")
    roots = components(links(points.select("fp"), points.count(), radius)).withColumnsRenamed({"node": "fp"})
    rooted = materialize(points.join(roots, "fp", "left").select("fp", "head", "rows", F.coalesce("root", "fp").alias("root")), "rooted-points")
    first = rooted.groupBy("root").agg(F.min("head").alias("first"), F.count(F.lit(1)).alias("__tm_rows"))
    of_point = join_lines(rooted.select("fp", "root", "rows"), first, "root", rooted.count()).select("fp", "first", F.col("rows").alias("__tm_rows"))
    met = join_lines(rows.select("node", "n", "fp"), of_point, "fp", total).where("node <> first.node")
    return met.select(F.col("node").alias("a"), F.col("first.node").alias("b"), F.col("n").alias("na"), F.col("first.n").alias("nb"))


def _common(counts: DataFrame, total: int) -> np.ndarray:
    """The shingles of over one row in ``COMMON``; a text's length times so many, at most."""
    often = counts.groupBy("doc_id").agg(F.sum("n").alias("n")).where(F.col("n") > max(16, total // COMMON))
    return np.sort(np.array([r["doc_id"] for r in often.select("doc_id").collect()], np.int64).view(np.uint64))


def _prefixes(docs: DataFrame, common: np.ndarray, shingle: int, least: Fraction) -> DataFrame:
    shared = docs.sparkSession.sparkContext.broadcast(common)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forget()
        for batch in slices(batches):
            sizes, firsts = [], []
            for text in batch.column(1).to_pylist():
                found = shingles(text, shingle)
                sizes.append(len(found))
                firsts.append(prefix(found, shared.value, least).view(np.int64))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sizes, pa.int32()), pa.array(firsts, pa.list_(pa.int64()))], ["node", "n", "firsts"])

    return docs.select(_node().alias("node"), "text").mapInArrow(run, "node binary, n int, firsts array<long>")


def _left_out(firsts: DataFrame, roots: DataFrame, least: Fraction) -> DataFrame:
    """All pairs (a, na, b, nb) of different components that may be alike, from ``firsts`` (node, n, firsts)."""
    rooted = firsts.join(roots, "node", "left").select("node", "n", F.coalesce("root", "node").alias("root"), F.posexplode("firsts").alias("at", "first"))
    key = F.xxhash64("root")
    several = rooted.groupBy("first").agg(F.min(key).alias("r"), F.max(key).alias("s"), F.count(F.lit(1)).alias("__tm_rows")).where("r <> s").select("first", "__tm_rows")
    lines = firsts.agg(F.coalesce(F.sum(F.size("firsts")), F.lit(0))).first()[0]
    met = materialize(join_lines(rooted, several, "first", lines), "met")
    # The largest component at a shingle isn't paired with itself, so a large group costs its size.
    most = met.groupBy("first", "root").agg(F.count(F.lit(1)).alias("c")).groupBy("first").agg(F.max_by("root", F.struct("c", "root")).alias("most"))
    a = met.join(most, "first").where("root <> most").select("first", "most", *(F.col(c).alias(f"{c}_a") for c in ("node", "n", "at", "root")))
    b = met.select("first", *(F.col(c).alias(f"{c}_b") for c in ("node", "n", "at", "root")))
    pairs = a.join(b, "first").where((F.col("root_a") < F.col("root_b")) | (F.col("root_b") == F.col("most")) & (F.col("root_a") != F.col("root_b")))
    # Of the first shingle that both have: what can still follow in both must do.
    rest = F.least(F.col("n_a") - F.col("at_a"), F.col("n_b") - F.col("at_b"))
    pairs = pairs.where(rest * (least.numerator + least.denominator) >= (F.col("n_a") + F.col("n_b")) * least.numerator)
    return pairs.select(F.col("node_a").alias("a"), F.col("node_b").alias("b"), F.col("n_a").alias("na"), F.col("n_b").alias("nb"))


def _finer(shift: int) -> Column:
    """A row's bands, or pairs of bands ``shift`` apart."""
    if not shift:
        return F.col("bands")
    return F.transform(F.sequence(F.lit(0), F.lit(BANDS - 1)), lambda k: F.xxhash64(F.get("bands", k), F.get("bands", (k + shift) % BANDS), k))


def _roots(found: DataFrame) -> DataFrame:
    """The components of links; the tables of the search go."""
    with passing_tables(found.sparkSession):
        return materialize(components(found), "roots", stays=True)


def _banded_links(docs: DataFrame, rows: DataFrame, total: int, shingle: int, least: Fraction, radius: int) -> DataFrame:
    """The links that SimHash groups and bands lead to. A step's tables go when it is done."""
    spark = docs.sparkSession
    with passing_tables(spark):
        grouped = materialize(_grouped(rows, total, radius), "groups", stays=True)
    banded = rows.select("node", "n", F.explode("bands").alias("band"))
    heads = banded.groupBy("band").agg(F.min(F.struct("node", "n")).alias("head"), F.max("node").alias("last"), F.count(F.lit(1)).alias("__tm_rows")).where("head.node <> last").select("band", "head", "__tm_rows")
    with passing_tables(spark):
        hits = materialize(join_lines(banded, heads, "band", BANDS * total).distinct(), "candidates", stays=True)
    asked = hits.select("node").unionByName(grouped.select(F.explode(F.array("a", "b")).alias("node"))).distinct()
    sets = materialize(_sets(docs, asked, shingle), "sets")
    stars = hits.where("node <> head.node").select(F.col("node").alias("a"), F.col("head.node").alias("b"), F.col("n").alias("na"), F.col("head.n").alias("nb"))
    with passing_tables(spark):
        found = materialize(_verified(grouped.unionByName(stars), sets, least), "links", stays=True)
    roots = _roots(found)
    shared = materialize(rows.join(hits.select("node").distinct(), "node", "left_semi").select("node", "n", "bands"), "shared")
    lines = BANDS * shared.count()
    for shift, pick in ROUNDS:
        with passing_tables(spark):
            named = shared.join(roots, "node", "left").select("node", "n", F.coalesce("root", "node").alias("root"), F.posexplode(_finer(shift)).alias("place", "band"))
            named = materialize(named.drop("place"), "finer")
            ends = named.groupBy("band").agg(pick(F.struct("node", "n", "root")).alias("head"), F.min("root").alias("r"), F.max("root").alias("s"), F.count(F.lit(1)).alias("__tm_rows"))
            met = join_lines(named, ends.where("r <> s").select("band", "head", "__tm_rows"), "band", lines).where("root <> head.root")
            pairs = met.select(F.col("node").alias("a"), F.col("head.node").alias("b"), F.col("n").alias("na"), F.col("head.n").alias("nb"))
            more = materialize(_verified(pairs, sets, least), "more-links", stays=True)
        if not more.isEmpty():
            found = found.unionByName(more)
            roots = _roots(found)
    return found


def keep_first(docs: DataFrame, shingle: int = SHINGLE, least: Fraction = LEAST, radius: int = RADIUS) -> DataFrame:
    """The rows of ``docs`` that stay, all columns kept."""
    spark = docs.sparkSession
    with passing_tables(spark):
        every = materialize(_signatures(docs, shingle), "signatures")
        rows = every.where("node is not null")
        total = rows.count()
        common = _common(every.where("node is null"), total)
        with passing_tables(spark):
            found = materialize(_banded_links(docs, rows, total, shingle, least, radius), "links", stays=True)
        roots = _roots(found)
        with passing_tables(spark):
            pairs = _left_out(materialize(_prefixes(docs, common, shingle, least), "prefixes"), roots, least)
            pairs = materialize(pairs.where(F.least("na", "nb") * least.denominator >= F.greatest("na", "nb") * least.numerator).distinct(), "left-out")
            pairs = materialize(_possible(pairs, rows, least), "possible")
            asked = pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct()
            more = materialize(_verified(pairs, materialize(_sets(docs, asked, shingle), "sets"), least), "more-links", stays=True)
        if not more.isEmpty():
            roots = _roots(found.unionByName(more))
        members = roots.unionByName(roots.select(F.col("root").alias("node"), "root").distinct())
        named = materialize(rows.select("node", "doc_id").join(members, "node").select("node", "doc_id", "root"), "rooted")
        first = named.groupBy("root").agg(F.min(F.struct(F.col("doc_id").isNull(), "doc_id", "node")).alias("first"), F.count(F.lit(1)).alias("__tm_rows"))
        gone = join_lines(named, first, "root", named.count()).where("node <> first.node").select(F.col("node").alias("__tm_node")).distinct()
        gone = materialize(gone, "gone", stays=True)
        twice = rows.groupBy(F.col("node").alias("__tm_node")).agg(F.count(F.lit(1)).alias("__tm_n")).where("__tm_n > 1").select("__tm_node")
        twice = materialize(twice, "twice", stays=True)
    kept = docs.withColumn("__tm_node", _node()).join(gone, "__tm_node", "left_anti")
    if twice.isEmpty():
        return kept.select(*docs.columns)
    again = kept.join(twice, "__tm_node", "left_semi").dropDuplicates(["__tm_node"])
    return kept.join(twice, "__tm_node", "left_anti").select(*docs.columns).unionByName(again.select(*docs.columns))
