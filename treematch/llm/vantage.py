"""Near duplicates by SimHash fingerprints, linked exactly through vantage-point trees.

Fingerprints: per text, the majority bits of the XXH64 values of its word shingles. Two of them link when they
differ in at most ``RADIUS`` bits; documents that links connect form a component.

* Equal fingerprints are one point from the start, so copies cost nothing.
* Two points within RADIUS are within RADIUS / 2 in the upper or in the lower 32 bits. For either half, a vantage-point tree
  (fitted to a bounded sample, so only its balance depends on that) cuts the space into shards by distance from vantage
  points. Every point lives in one shard; where its distance is so near a threshold that a partner may live on the other
  side (triangle inequality), a copy of it goes there as a query. Only outer points cross to the inner side: one
  of two partners suffices.
* Within a shard the same cuts go on until few points are left, which are compared bit by bit over all 64. Triangle bounds
  also work the other way: points that are near enough to a vantage point together are linked without comparison, and sets that are one
  component already are left alone. So a dense group costs its size, not its square, and a shard returns a forest, never all pairs.
* Forests meet in a distributed connected-components loop (every node takes the least label around it), each round cut by a written table.

Defined results: null, empty and blank texts have fingerprint zero and are linked like any other; fewer words than a
shingle are one shingle; rows that repeat an id are separate rows; null ids take part but name no component (a
component of null ids only has a null id); an empty table gives no rows."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treematch.llm.common import byte_words, join_lines, materialize, slices

SHINGLE = 4
RADIUS = 4
SEED = 42
FIT_SAMPLE, LEAST_SAMPLE = 1 << 20, 20_000
SHARD_POINTS = 16_384
MIN_DEPTH = 4
MOST_TASKS = 20_000
EDGES = 200_000
FEW = 96
_LOW = np.uint64(0xFFFFFFFF)
_MASKS = (_LOW, _LOW << np.uint64(32))
_ALL = ~np.uint64(0)


def fingerprint(text: str | None, shingle: int = SHINGLE) -> int:
    from xxhash import xxh64_intdigest as digest

    words = byte_words(text)
    if not words:
        return 0
    data = b" ".join(words)
    if len(words) <= shingle:
        hashes = [digest(data, SEED)]
    else:
        cuts = [-1, *(i for i, c in enumerate(data) if c == 32), len(data)] if len(words) < 8 else np.concatenate([[-1], np.flatnonzero(np.frombuffer(data, np.uint8) == 32), [len(data)]]).tolist()
        hashes = [digest(data[a + 1 : b], SEED) for a, b in zip(cuts, cuts[shingle:], strict=False)]
    return majority(np.array(hashes, np.uint64))


def majority(h: np.ndarray) -> int:
    """The bits that over half the hashes have."""
    ones = np.zeros(64, np.int64)
    for at in range(0, len(h), 1 << 16):
        part = h[at : at + (1 << 16)]
        ones += np.unpackbits(part.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(h), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, shingle: int = SHINGLE, carry: list[str] | None = None) -> DataFrame:
    """doc_id and fp (the 64 bits as a signed long), and the columns ``carry`` as they are."""
    carry = carry or []

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            fp = np.array([fingerprint(t, shingle) for t in batch.column(1).to_pylist()], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fp), *batch.columns[2:]], ["doc_id", "fp", *carry])

    rows = docs.select(F.col("doc_id").cast("long"), "text", *carry)
    return rows.mapInArrow(run, ", ".join(["doc_id long, fp long", *(f"{c} {rows.schema[c].dataType.simpleString()}" for c in carry)]))


def _distance(x: np.ndarray, v: np.uint64, mask: np.uint64) -> np.ndarray:
    return np.bitwise_count((x ^ v) & mask).astype(np.int16)


@dataclass(frozen=True)
class Cut:
    """Points within ``at`` of the vantage point under the mask are inner; ``reach`` bounds a partner's distance under it."""

    point: np.uint64
    mask: np.uint64
    reach: int
    at: int


def choose_cut(points: np.ndarray, half: np.uint64, radius: int, rng: np.random.Generator, tries: int = 8, keep: float = 0.3) -> Cut | None:
    """The cut with the fewest points near its threshold; None if no cut leaves a fair share of points on either side."""
    seen = points if len(points) <= 2000 else points[rng.choice(len(points), 2000, replace=False)]
    best, least = None, 2.0
    for mask, reach in ((half, radius // 2), (_ALL, radius)):
        for v in seen[rng.choice(len(seen), min(tries, len(seen)), replace=False)]:
            below = np.cumsum(np.bincount(_distance(seen, v, mask), minlength=66 + reach)) / len(seen)
            for at in range(64):
                if keep <= below[at] <= 1 - keep:
                    crossing = below[at + reach] - (below[at - reach] if at >= reach else 0.0)
                    if crossing + abs(below[at] - 0.5) / 4 < least:
                        best, least = Cut(v, mask, reach, at), crossing + abs(below[at] - 0.5) / 4
    return best


def fit_tree(points: np.ndarray, half: np.uint64, radius: int, depth: int, rng: np.random.Generator):
    """Nested (cut, inner, outer); None where a shard begins."""
    if not depth or len(points) < 2:
        return None
    cut = choose_cut(points, half, radius, rng, keep=0.4) or choose_cut(points, half, radius, rng, keep=0.2)
    if cut is None:
        return None
    inner = _distance(points, cut.point, cut.mask) <= cut.at
    return cut, fit_tree(points[inner], half, radius, depth - 1, rng), fit_tree(points[~inner], half, radius, depth - 1, rng)


def route(tree, points: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(point's index, shard, whether it lives there) for every shard that a point lives in or is asked in."""
    out: list[tuple[np.ndarray, int, bool]] = []
    shards = 0

    def walk(node, home: np.ndarray, asked: np.ndarray) -> None:
        nonlocal shards
        if node is None:
            out.append((home, shards, True))
            out.append((asked, shards, False))
            shards += 1
            return
        cut, inner, outer = node
        dh, da = _distance(points[home], cut.point, cut.mask), _distance(points[asked], cut.point, cut.mask)
        near = (dh > cut.at) & (dh - cut.reach <= cut.at)
        walk(inner, home[dh <= cut.at], np.concatenate([asked[da - cut.reach <= cut.at], home[near]]))
        walk(outer, home[dh > cut.at], asked[da + cut.reach > cut.at])

    everything = np.arange(len(points))
    walk(tree, everything, everything[:0])
    return (
        np.concatenate([i for i, _, _ in out]),
        np.concatenate([np.full(len(i), s, np.int32) for i, s, _ in out]),
        np.concatenate([np.full(len(i), h) for i, _, h in out]),
    )


class Forest:
    """Union-find over 0..n-1 in whole arrays; roots are the least members."""

    def __init__(self, n: int):
        self.parent = np.arange(n)

    def roots(self, i: np.ndarray) -> np.ndarray:
        r = self.parent[i]
        while True:
            up = self.parent[r]
            if (up == r).all():
                self.parent[i] = r
                return r
            r = up

    def join(self, a: np.ndarray, b: np.ndarray) -> None:
        while len(a):
            a, b = self.roots(a), self.roots(b)
            differ = a != b
            a, b = a[differ], b[differ]
            np.minimum.at(self.parent, np.maximum(a, b), np.minimum(a, b))

    def is_one(self, i: np.ndarray) -> bool:
        r = self.roots(i)
        return bool((r == r[0]).all())


class Linker:
    """Joins all points of a shard that are within the radius."""

    def __init__(self, points: np.ndarray, half: np.uint64, radius: int):
        self.x, self.half, self.radius, self.forest, self.rng = points, half, radius, Forest(len(points)), np.random.default_rng(len(points))

    def _compare(self, a: np.ndarray, b: np.ndarray) -> None:
        step = max(1, (1 << 20) // max(1, len(b)))
        for k in range(0, len(a), step):
            i, j = np.nonzero(np.bitwise_count(self.x[a[k : k + step], None] ^ self.x[None, b]) <= self.radius)
            self.forest.join(a[k + i], b[j])

    def among(self, home: np.ndarray) -> None:
        """All partners among ``home``."""
        todo = [home]
        while todo:
            home = todo.pop()
            if len(home) < 2 or self.forest.is_one(home):
                continue
            if len(home) <= FEW:
                self._compare(home, home)
                continue
            # Near the vantage point, any two are within the radius of each other.
            v = self.x[home[self.rng.integers(len(home))]]
            close = home[_distance(self.x[home], v, _ALL) <= self.radius // 2]
            self.forest.join(close, np.full(len(close), close[0]))
            if self.forest.is_one(home):
                continue
            cut = choose_cut(self.x[home], self.half, self.radius, self.rng, tries=3, keep=0.1)
            if cut is None:
                self._compare(home, home)
                continue
            d = _distance(self.x[home], cut.point, cut.mask)
            inner, outer = home[d <= cut.at], home[d > cut.at]
            todo += [inner, outer]
            self.between(home[(d > cut.at) & (d - cut.reach <= cut.at)], inner)

    def between(self, asked: np.ndarray, home: np.ndarray) -> None:
        """All partners of ``asked`` among ``home``."""
        todo = [(asked, home)]
        while todo:
            asked, home = todo.pop()
            if not len(asked) or not len(home):
                continue
            if self.forest.is_one(np.concatenate([asked, home])):
                continue
            if len(home) <= FEW or len(asked) * len(home) <= FEW * FEW:
                self._compare(asked, home)
                continue
            cut = choose_cut(self.x[home], self.half, self.radius, self.rng, tries=3, keep=0.1)
            if cut is None:
                self._compare(asked, home)
                continue
            far = _distance(self.x[home], cut.point, _ALL)
            whole = _distance(self.x[asked], cut.point, _ALL) + far.max() <= self.radius  # linked with all of home
            if whole.any():
                all_ = np.concatenate([asked[whole], home])
                self.forest.join(all_, np.full(len(all_), all_[0]))
                asked = asked[~whole]
            d, da = _distance(self.x[home], cut.point, cut.mask), _distance(self.x[asked], cut.point, cut.mask)
            todo.append((asked[da - cut.reach <= cut.at], home[d <= cut.at]))
            todo.append((asked[da + cut.reach > cut.at], home[d > cut.at]))


def link_shard(points: np.ndarray, lives: np.ndarray, half: np.uint64, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """(point, root) of the shard's forest, without the roots themselves."""
    linker = Linker(points, half, radius)
    home, asked = np.flatnonzero(lives), np.flatnonzero(~lives)
    linker.among(home)
    linker.between(asked, home)
    roots = linker.forest.roots(np.arange(len(points)))
    moved = roots != np.arange(len(points))
    return points[moved], points[roots[moved]]


def links(points: DataFrame, n: int, radius: int) -> DataFrame:
    """Forest edges (a, b) of all shards over the distinct fingerprints ``points`` (fp)."""
    depth = max(MIN_DEPTH, int(np.ceil(np.log2(max(1, n / SHARD_POINTS)))))
    size = min(FIT_SAMPLE, max(LEAST_SAMPLE, 16 << depth))
    # A share of the points by a hash, some ``size`` of them, so no more than that leaves the executors.
    chosen = points.where(F.pmod(F.xxhash64("fp", F.lit(3)), F.lit(1 << 40)) < int((1 << 40) * min(1.0, size / max(1, n))))
    sample = np.sort(chosen.toPandas()["fp"].to_numpy(np.int64).view(np.uint64))
    trees = [fit_tree(sample, mask, radius, depth, np.random.default_rng(k)) for k, mask in enumerate(_MASKS)]

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = batch.column(0).to_numpy().view(np.uint64)
            for k, tree in enumerate(trees):
                i, shard, lives = route(tree, x)
                yield pa.RecordBatch.from_arrays([pa.array(shard * 2 + k, pa.int32()), pa.array(lives), pa.array(x[i].view(np.int64))], ["shard", "lives", "fp"])

    def match(table: pa.Table) -> pa.Table:
        half = _MASKS[table.column("shard")[0].as_py() % 2]
        order = np.argsort(table.column("fp").to_numpy().view(np.uint64))
        a, b = link_shard(table.column("fp").to_numpy().view(np.uint64)[order], table.column("lives").to_numpy(zero_copy_only=False)[order], half, radius)
        return pa.table({"a": pa.array(a.view(np.int64)), "b": pa.array(b.view(np.int64))})

    dealt = points.mapInArrow(deal, "shard int, lives boolean, fp long")
    # Matching costs CPU, not bytes, so the number of tasks is named: as many as shards, within reason.
    parts = max(points.sparkSession.sparkContext.defaultParallelism, min(2 << depth, MOST_TASKS))
    return dealt.repartition(parts, "shard").groupBy("shard").applyInArrow(match, "a long, b long")


def components(edges: DataFrame) -> DataFrame:
    """(node, root) for every node of ``edges`` (a, b): the least node of its component. Alternates two rewrites that keep
    components: every neighbour above a node is hung on the least node around it; then every neighbour below. Edges
    never grow in number, and the rounds needed grow with the log of a component's width."""

    def star(pairs: DataFrame, total: int) -> DataFrame:
        least = pairs.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"), F.count(F.lit(1)).alias("__tm_rows"))
        return join_lines(pairs, least, "u", total, parts)

    edges = materialize(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "edges")
    n = edges.count()
    if not n:
        return edges.select(F.col("u").alias("node"), F.col("v").alias("root"))
    state, parts = None, max(1, -(-n // EDGES))
    while True:
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = materialize(star(both, 2 * n).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).coalesce(parts).distinct().coalesce(parts), "edges")
        down = star(large, n)
        small = down.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(down.select("u", F.col("m").alias("v")))
        edges = materialize(small.where("u <> v").coalesce(parts).distinct().coalesce(parts), "edges")
        now = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == state:
            return edges.select(F.col("u").alias("node"), F.col("v").alias("root"))
        state, n = now, now[0]


def cluster(docs: DataFrame, radius: int = RADIUS, shingle: int = SHINGLE) -> DataFrame:
    """doc_id, fp, component_id for every row of ``docs``."""
    rows = materialize(fingerprints(docs, shingle), "fingerprints")
    points = materialize(rows.groupBy("fp").agg(F.min("doc_id").alias("least"), F.count(F.lit(1)).alias("rows")), "points")
    n = points.count()
    roots = components(links(points.select("fp"), n, radius)).withColumnsRenamed({"node": "fp"})
    rooted = materialize(points.join(roots, "fp", "left").select("fp", "least", "rows", F.coalesce("root", "fp").alias("root")), "rooted")
    first = rooted.groupBy("root").agg(F.min("least").alias("component_id"), F.count(F.lit(1)).alias("__tm_rows"))
    of_point = join_lines(rooted.select("fp", "root", "rows"), first, "root", n).select("fp", "component_id", F.col("rows").alias("__tm_rows"))
    total = rows.count()
    return join_lines(rows, of_point, "fp", total).select("doc_id", "fp", "component_id")


def keep_first(docs: DataFrame, radius: int = RADIUS, shingle: int = SHINGLE) -> DataFrame:
    """One row of every component stays: of its rows the one of the least id (null ids last), of rows that repeat that id the one of the
    least text hash, of rows that repeat both any one. Decided by row: the key is the id and the text."""
    shown = F.concat(F.coalesce(F.col("doc_id").cast("string"), F.lit("-")), F.lit(":"), F.coalesce("text", F.lit("")))
    keyed = docs.withColumn("__tm_key", F.unhex(F.md5(shown.cast("binary"))))
    rows = materialize(fingerprints(keyed, shingle, ["__tm_key"]), "fingerprints")
    least = F.min(F.struct(F.col("doc_id").isNull().alias("none"), F.col("doc_id").alias("id"), F.col("__tm_key").alias("key")))
    points = materialize(rows.groupBy("fp").agg(least.alias("least")), "points")
    roots = components(links(points.select("fp"), points.count(), radius)).withColumnsRenamed({"node": "fp"})
    firsts = points.join(roots, "fp", "left").groupBy(F.coalesce("root", "fp").alias("root")).agg(F.min("least").alias("least"))
    stays = firsts.select(F.col("least.key").alias("__tm_key"))
    return keyed.join(stays, "__tm_key", "left_semi").dropDuplicates(["__tm_key"]).select(*docs.columns)
