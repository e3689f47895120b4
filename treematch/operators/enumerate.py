"""Answers from members: tuples over the returning query nodes, each once, in document order, without ever listing full matches.

From a returning node, a chain of non-returning ones is walked set by set (``effects.hop``), so a pair of returning nodes
comes up once; branches are joined on their shared node; groups are lists gathered before any join; an optional branch is a
left join on its own edge. A non-returning node above two returning branches is carried as a hidden column and removed at the end,
the one case that needs a distinct.
"""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from treematch.operators.effects import hop
from treematch.operators.members import Members, scan
from treematch.operators.onepass import one_pass, takes
from treematch.plans.pattern import CHILD, GROUP, NONE, RETURN, Node, Pattern


def _with_hidden(p: Pattern) -> tuple[Pattern, set[str]]:
    """Non-returning nodes with several returning branches become hidden returns."""
    hidden: set[str] = set()

    def mark(n: Node) -> Node:
        branching = n.role == NONE and sum(c.returns for c in n.children) > 1
        if branching:
            hidden.add(n.name)
        return replace(n, role=RETURN if branching else n.role, children=tuple(map(mark, n.children)))

    return replace(p, root=mark(p.root)), hidden


def enumerate_members(members: Members, p: Pattern) -> DataFrame:
    p, hidden = _with_hidden(p)
    if not p.root.returns:
        raise ValueError("nothing returns; use count_matches")

    def reached(n: Node, column: str) -> DataFrame:
        m = members.of(n.name)
        return m.withColumn("__a", F.col(column) if column else F.lit(0).cast("long"))

    def chain(start: DataFrame, first: Node, single: bool) -> tuple[DataFrame, Node, bool]:
        """Walks from ``start`` over ``first`` to the next returning node: (pairs, that node, whether an edge was optional)."""
        here, n, optional = hop(start, members.of(first.name), first.axis, single, members.engine), first, first.optional
        while n.role == NONE:
            n = next(c for c in n.children if c.returns)
            here, optional = hop(here, members.of(n.name), n.axis, False, members.engine), optional or n.optional
        return here, n, optional

    def relation(n: Node) -> DataFrame:
        """(doc_id, n and what returns below it), one row per tuple."""
        out = members.of(n.name).select("doc_id", F.col("node_id").alias(n.name))
        for branch in n.children:
            if not branch.returns:
                continue
            pairs, to, optional = chain(reached(n, "node_id"), branch, True)
            pairs = pairs.select("doc_id", F.col("__a").alias(n.name), F.col("node_id").alias(to.name))
            if to.role == GROUP:
                lists = pairs.groupBy("doc_id", n.name).agg(F.concat_ws(",", F.transform(F.array_sort(F.collect_list(to.name)), lambda x: x.cast("string"))).alias(to.name))
                out = out.join(lists, ["doc_id", n.name], "left" if optional else "inner").withColumn(to.name, F.coalesce(to.name, F.lit("")))
            else:
                below = pairs.join(relation(to), ["doc_id", to.name]) if any(c.returns for c in to.children) else pairs
                out = out.join(below, ["doc_id", n.name], "left" if optional else "inner")
        return out

    if p.root.role == NONE:
        first = next(c for c in p.root.children if c.returns)
        pairs, to, _ = chain(reached(p.root, ""), first, False)
        if to.role == GROUP:
            result = pairs.groupBy("doc_id").agg(F.concat_ws(",", F.transform(F.array_sort(F.collect_list("node_id")), lambda x: x.cast("string"))).alias(to.name))
        else:
            start = pairs.select("doc_id", F.col("node_id").alias(to.name))
            result = start.join(relation(to), ["doc_id", to.name]) if any(c.returns for c in to.children) else start
    elif p.root.role == GROUP:
        result = members.of(p.root.name).groupBy("doc_id").agg(F.concat_ws(",", F.transform(F.array_sort(F.collect_list("node_id")), lambda x: x.cast("string"))).alias(p.root.name))
    else:
        result = relation(p.root)
    shown = ["doc_id", *(n.name for n in p.returned if n.name not in hidden)]
    return result.select(*shown).distinct() if hidden else result.select(*shown)


def enumerate_pattern(nodes: DataFrame, p: Pattern, engine: str = "window", prefix: bool = False, ordered: bool = False) -> DataFrame:
    """doc_id and a column per returning query node (node ids; comma text for groups). ``ordered`` adds ``pos``, the tuple's
    rank in its document. ``engine`` "auto" takes the window form unless a document is too large for a task. In the window form, patterns
    whose nodes all return go through each document once (``one_pass``) where all documents fit a task."""
    from treematch.operators.early import engine_for

    if engine == "auto":
        engine = engine_for(nodes)
    if engine == "window" and not prefix and takes(nodes, p) and engine_for(scan(nodes, p)) == "window":
        out = one_pass(nodes, p)
    else:
        out = enumerate_members(Members(nodes, p, engine, prefix, cut=len(p.nodes) > 2), p)
    return with_pos(out) if ordered else out


def with_pos(tuples: DataFrame) -> DataFrame:
    columns = [F.col(c).asc_nulls_first() for c in tuples.columns if c != "doc_id"]
    return tuples.withColumn("pos", F.row_number().over(Window.partitionBy("doc_id").orderBy(*columns)).cast("long"))


def count_matches(nodes: DataFrame, p: Pattern, engine: str = "joins") -> DataFrame:
    """(doc_id, n): full matches per document, as sums of products from the leaves up; no match is listed."""
    members = Members(nodes, p, engine)

    def counted(n: Node) -> DataFrame:
        out = members.of(n.name).withColumn("__n", F.lit(1).cast("decimal(38,0)"))
        for c in n.children:
            below = counted(c)
            up = F.col("parent_id") if c.axis == CHILD else F.explode("ancestors")
            sums = below.select(F.col("doc_id").alias("__doc"), up.alias("__parent"), F.col("__n").alias("__m")).groupBy("__doc", "__parent").agg(F.sum("__m").cast("decimal(38,0)").alias("__m"))
            same = (F.col("doc_id") == F.col("__doc")) & (F.col("node_id") == F.col("__parent"))
            factor = F.coalesce("__m", F.lit(1).cast("decimal(38,0)")) if c.optional else F.col("__m")
            out = out.join(sums, same, "left" if c.optional else "inner").withColumn("__n", (F.col("__n") * factor).cast("decimal(38,0)")).drop("__doc", "__parent", "__m")
        return out

    return counted(p.root).groupBy("doc_id").agg(F.sum("__n").cast("decimal(38,0)").alias("n"))
