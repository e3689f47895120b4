"""Answers before the document ends: fragments, per-fragment emission, and patterns taken apart at a hub.

A fragment is the subtree of an outermost element that may stand for the top branch node. Answers inside it depend on nothing but the
few elements above it, so it can be matched, emitted and forgotten; in a cluster it is also the key that spreads one huge document."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import replace

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from treematch.functions.tables import materialize
from treematch.operators.kernel import Matcher, answer_batches, answer_shapes, feed, kernel_match
from treematch.operators.effects import outermost_by_join
from treematch.operators.members import flags, local_test, scan
from treematch.operators.enumerate import count_matches, enumerate_pattern
from treematch.plans.pattern import CHILD, DESCENDANT, GROUP, NONE, RETURN, Node, Pattern


def _path_to(p: Pattern, name: str) -> list[Node]:
    return next(path[: [n.name for n in path].index(name) + 1] for path in p.paths() if any(n.name == name for n in path))


def _spine_pattern(p: Pattern) -> Pattern:
    """The path from the root to the top branch node, without anything else."""
    chain = _path_to(p, p.top_branch().name)
    node = replace(chain[-1], children=(), formula=None)
    for above in reversed(chain[:-1]):
        node = replace(above, children=(node,), formula=None)
    return Pattern(node, p.anchored)


FEW = 1000


def _below(nodes: DataFrame, above: DataFrame, axis: str) -> DataFrame:
    """The nodes that have a parent (an ancestor) in ``above``. Up to ``FEW`` nodes above are broadcast, as they may have everything below them."""
    few = above.select("doc_id").limit(FEW + 1).count() <= FEW
    ids = above.select("doc_id", F.col("node_id").alias("__up"))
    if axis == CHILD:
        ids = ids.withColumnRenamed("__up", "parent_id")
        return nodes.join(F.broadcast(ids) if few else ids, ["doc_id", "parent_id"], "left_semi")
    if few:
        lists = ids.groupBy("doc_id").agg(F.collect_list("__up").alias("__up"))
        return nodes.join(F.broadcast(lists), "doc_id").where(F.arrays_overlap("ancestors", "__up")).drop("__up")
    held = nodes.select("doc_id", "node_id", F.explode("ancestors").alias("__up")).join(ids, ["doc_id", "__up"], "left_semi").select("doc_id", "node_id").distinct()
    return nodes.join(held, ["doc_id", "node_id"], "left_semi")


def _levels(tops: DataFrame) -> list[int]:
    return sorted(r["level"] for r in tops.select("level").distinct().collect())


def _tops(nodes: DataFrame, p: Pattern) -> DataFrame:
    """(doc_id, frag_id, parent_id, level, ancestors) of the outermost top-branch candidates, by joins from the root down."""
    base, held = scan(nodes, p), None
    for q in _path_to(p, p.top_branch().name):
        if q.axis not in (CHILD, DESCENDANT):
            raise ValueError("sibling steps need the window form")
        here = base.where(local_test(q, p))
        held = here if held is None else _below(here, held, q.axis)
    columns = ("doc_id", F.col("node_id").alias("frag_id"), "parent_id", "level", "ancestors")
    tops = materialize(held.select(*columns), "tops")
    if len(_levels(tops)) < 2:  # none can lie in another
        return tops
    return materialize(outermost_by_join(tops.withColumnRenamed("frag_id", "node_id")).select(*columns), "tops")


def _asked(base: DataFrame, levels: list[int]) -> DataFrame:
    """The nodes of ``base`` with the ancestors (``frag_id``) on the levels where tops are, as many as a document is deep, at most."""
    line = F.concat("ancestors", F.array("node_id"))
    if len(levels) == 1:
        return base.withColumn("frag_id", F.get(line, F.lit(levels[0] - 1))).where("frag_id is not null")
    return base.withColumn("frag_id", F.explode(F.filter(F.array(F.lit(None).cast("long"), *(F.get(line, F.lit(k - 1)) for k in levels)), lambda x: x.isNotNull())))


def _inside(base: DataFrame, tops: DataFrame, *keep: str) -> DataFrame:
    """The nodes of ``base`` that lie in a fragment, with ``frag_id`` and the columns ``keep`` of its top. Tops aren't nested, so one of them holds a node."""
    return _asked(base, _levels(tops)).join(tops.select("doc_id", "frag_id", *keep), ["doc_id", "frag_id"])


def _named(wanted: DataFrame, above: DataFrame) -> DataFrame:
    """``above`` for the rows (doc_id, node_id, unit) of ``wanted``. Nodes that over a thousandth of the rows ask for, so fewer than a thousand, are broadcast."""
    counts = wanted.groupBy("doc_id", "node_id").agg(F.count(F.lit(1)).alias("__n"))
    lines = materialize(above.join(counts, ["doc_id", "node_id"]), "above")
    total = lines.agg(F.coalesce(F.sum("__n"), F.lit(0))).first()[0]
    hot = F.col("__n") > max(256, total // 1000)
    few = F.broadcast(lines.where(hot).drop("__n"))
    cold = wanted.join(F.broadcast(lines.where(hot).select("doc_id", "node_id")), ["doc_id", "node_id"], "left_anti")
    return cold.join(lines.where(~hot).drop("__n"), ["doc_id", "node_id"]).unionByName(wanted.join(few, ["doc_id", "node_id"]))


def fragments(nodes: DataFrame, p: Pattern, engine: str = "auto") -> DataFrame:
    """Scanned nodes with ``frag_id``: the id of the outermost top-branch candidate around the node, 0 on the spine. The window form sorts a
    document in a task; the join form works on (document, ancestor) keys, so a document may be as large as the table."""
    top = p.top_branch().name
    spine = _spine_pattern(p)
    wanted = scan(nodes, p).columns
    if engine_for(nodes) == "joins" if engine == "auto" else engine == "joins":
        base = scan(nodes, p)
        around = _inside(base.select("doc_id", "node_id", "ancestors"), _tops(nodes, p)).select("doc_id", "node_id", "frag_id")
        return base.join(around, ["doc_id", "node_id"], "left").select(*wanted, F.coalesce("frag_id", F.lit(0)).alias("frag_id"))
    keep = nodes.select(*wanted) if p.labels is None else nodes.select(*wanted).where(F.col("label").isin(sorted(p.labels)))
    candidate = flags(keep, spine, prefix=True).where(f"m_{top}").select("doc_id", "node_id", F.lit(True).alias("__top"))
    marked = keep.join(candidate, ["doc_id", "node_id"], "left")
    before = Window.partitionBy("doc_id").orderBy("left_pos").rowsBetween(Window.unboundedPreceding, -1)
    upto = Window.partitionBy("doc_id").orderBy("left_pos").rowsBetween(Window.unboundedPreceding, 0)
    open_end = F.max(F.when(F.col("__top"), F.col("right_pos"))).over(before)
    outer = marked.withColumn("__outer", F.coalesce("__top", F.lit(False)) & F.coalesce(open_end < F.col("left_pos"), F.lit(True)))
    last = lambda c: F.last(F.when(F.col("__outer"), F.col(c)), ignorenulls=True).over(upto)
    inside = last("right_pos") >= F.col("right_pos")
    return outer.select(*wanted, F.when(inside, last("node_id")).otherwise(0).cast("long").alias("frag_id"))


LARGE_DOCUMENT = 1_000_000


SHARE, TOGETHER = 200_000, 64  # a unit of a large document: nodes at most (but for a fragment that is larger), fragments at most


def largest(nodes: DataFrame) -> int:
    """Nodes of the largest document."""
    return nodes.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 0


def engine_for(nodes: DataFrame, limit: int = LARGE_DOCUMENT) -> str:
    """``window`` where every document fits a task (up to ``limit`` nodes), else ``joins``; one narrow aggregate. Nodes without positions have
    the join form only."""
    if "left_pos" not in nodes.columns:
        return "joins"
    return "joins" if largest(nodes) > limit else "window"


def _placed(rows: list[tuple]) -> list[tuple]:
    """(node_id, label, level, tests) in pre-order with positions of their own: a node ends before the next one on its level or above."""
    left, right, open_ = [0] * len(rows), [0] * len(rows), []
    at = 0
    for k, r in enumerate([*rows, (None, None, 0, None)]):
        while open_ and rows[open_[-1]][2] >= r[2]:
            at += 1
            right[open_.pop()] = at
        if k < len(rows):
            at += 1
            left[k] = at
            open_.append(k)
    return [(n, label, a, b, level, tests) for (n, label, level, tests), a, b in zip(rows, left, right, strict=True)]


def early_emit(nodes: DataFrame, p: Pattern, engine: str = "auto", large: int = LARGE_DOCUMENT) -> DataFrame:
    """The answers of ``enumerate_pattern``, given fragment by fragment. Documents that fit a task go through the matcher one by one, which gives
    a fragment's answers when it closes. The join form finds the fragments' tops first. Documents with positions and up to ``SHARE`` nodes go through the
    matcher whole, without what lies beside the fragments; of others, units do: a fragment, or the small fragments of one parent where no parent has
    more than ``TOGETHER``, with the elements above. A document with a fragment of more than ``large`` nodes, which nothing can leave before
    it closes, is answered by joins."""
    engine = engine_for(nodes) if engine == "auto" else engine
    if engine == "window":
        return kernel_match(nodes, p, early=True)
    bare = p.with_nodes(**{q.name: {"where": None} for q in p.nodes})
    tested = [q for q in p.nodes if q.where is not None]
    tests = (F.create_map(*(x for q in tested for x in (F.lit(q.name), F.coalesce(q.where(), F.lit(False))))) if tested else F.lit(None).cast("map<string,boolean>")).alias("tests")
    there = ("left_pos", "right_pos") if "left_pos" in nodes.columns else ()  # else positions are made of the levels
    columns = ("doc_id", "unit", "node_id", "label", "level", *there, *(["tests"] if tested else []))
    most = largest(nodes)
    small = bool(there) and most <= SHARE
    top = p.top_branch()
    tops = _tops(nodes, p)
    levels = _levels(tops)
    base = scan(nodes, p)
    whole = None
    alone = not top.children and len(levels) < 2  # every fragment is one node
    biggest = 1
    if not alone and (not small or most > large):
        sizes = _asked(base.select("doc_id", "node_id", "ancestors"), levels).groupBy("doc_id", "frag_id").agg(F.count(F.lit(1)).alias("n"))
        biggest = sizes.agg(F.max("n")).first()[0] or 1
        if biggest > large:  # of tops or of other nodes on their levels
            unbounded = materialize(sizes.where(F.col("n") > large).join(tops.select("doc_id", "frag_id"), ["doc_id", "frag_id"], "left_semi").select("doc_id").distinct(), "unbounded")
            if not unbounded.isEmpty():
                whole = enumerate_pattern(nodes.join(F.broadcast(unbounded), "doc_id", "left_semi"), p, "joins")
                base, tops = (df.join(F.broadcast(unbounded), "doc_id", "left_anti") for df in (base, tops))
    spine = {q.label for q in _path_to(p, top.name)[:-1]}
    on_spine = F.lit(True) if "*" in spine else F.col("label").isin(sorted(spine))
    rows = base.select("doc_id", "node_id", "label", "level", "ancestors", *there, tests)
    if small:
        # Positions tell what lies in what, so nodes that may stand above needn't be asked whether they do.
        units = rows.where(on_spine).unionByName(_inside(rows.where(~on_spine), tops).select(rows.columns)).withColumn("unit", F.lit(0).cast("long")).select(*columns)
    else:
        parents = tops.groupBy("doc_id", "parent_id").agg(F.count(F.lit(1)).alias("n"), F.first("ancestors").alias("ancestors"))
        by_parent = biggest * TOGETHER <= SHARE and (parents.agg(F.max("n")).first()[0] or 0) <= TOGETHER
        unit = F.col("parent_id" if by_parent else "frag_id").alias("unit")
        tops = tops.withColumn("unit", unit)
        if alone and top.label != "*" and not tested and not there:
            inside = tops.select("doc_id", "unit", F.col("frag_id").alias("node_id"), F.lit(top.label).alias("label"), "level")
        else:
            inside = _inside(rows, tops, "unit").select(*columns)
        asking = parents.withColumn("unit", unit) if by_parent else tops
        wanted = asking.select("doc_id", "unit", F.explode("ancestors").alias("node_id"))
        units = inside.unionByName(_named(wanted, rows.where(on_spine).drop("ancestors")).select(*columns))
    shown = [(n.name, n.role) for n in p.returned]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: list[tuple] = []
        m = Matcher(bare, found.append, early=True)

        def answers():
            for (doc_id, _), rows in by_key(batches):
                own = [(*r[:-1], dict(r[-1])) for r in rows]
                feed(m, [(n, label, a, b, level, outcome) for n, label, level, a, b, outcome in own] if there else _placed(own))
                yield doc_id, found
                found.clear()

        return answer_batches(answers(), shown) if tested else answer_shapes(batches, m, found, shown, 2, None if there else _placed)

    schema = ", ".join(["doc_id long", *(f"`{n}` {'string' if role == GROUP else 'long'}" for n, role in shown)])
    dealt = units.repartition("doc_id", "unit").sortWithinPartitions("doc_id", "unit", "node_id")
    out = dealt.mapInArrow(run, schema)
    out = out if top.returns else out.distinct()
    return out.unionByName(whole) if whole is not None else out


def by_key(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[tuple, list[tuple]]]:
    """The rows of each (document, unit) of sorted batches."""
    now, rows = None, []
    for batch in batches:
        for doc_id, unit, *row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if (doc_id, unit) != now:
                if rows:
                    yield now, rows
                now, rows = (doc_id, unit), []
            rows.append(row)
    if rows:
        yield now, rows


def order_output(tuples: DataFrame) -> DataFrame:
    """Document order for answers whose elements above the top branch came out late: one sort by the ids."""
    return tuples.orderBy(*(F.col(c).asc_nulls_first() for c in tuples.columns))


def decompose_hub(p: Pattern) -> tuple[Node, list[Pattern]]:
    """The top branch node, and one pattern per branch of it; all hold the hub as a returning node."""
    hub = p.top_branch()
    chain = _path_to(p, hub.name)
    out = []
    for c in hub.children:
        node = replace(hub, role=RETURN, children=(c,), formula=None)
        for above in reversed(chain[:-1]):
            node = replace(above, children=(node,), formula=None, role=above.role)
        out.append(Pattern(node, p.anchored))
    return hub, out


def hub_join(nodes: DataFrame, p: Pattern, engine: str = "window") -> DataFrame:
    """Each branch matched on its own, then joined at the hub: a branch's state never waits for another's."""
    hub, parts = decompose_hub(p)
    shared = ["doc_id", *(n.name for n in _path_to(p, hub.name) if n.role != NONE or n.name == hub.name)]
    result = None
    for part in parts:
        one = enumerate_pattern(nodes, part, engine)
        returns = part.node(hub.name).children[0].returns
        if result is None:
            result = one
        else:
            result = result.join(one, shared, "inner" if returns else "left_semi")
    return result.select("doc_id", *(n.name for n in p.returned))


def hub_count(nodes: DataFrame, p: Pattern, engine: str = "joins") -> DataFrame:
    """Full matches as the sum over hubs of the product of their branches' counts; the product is never listed."""
    return count_matches(nodes, p, engine)


__all__ = ["decompose_hub", "early_emit", "engine_for", "fragments", "hub_count", "hub_join", "order_output"]
