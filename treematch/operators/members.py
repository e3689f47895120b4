"""Which nodes match which query nodes: bottom-up membership, with an optional top-down prefix test.

A node is a member of a query node if its label and predicate hold and all mandatory branches below are satisfied. Two
physical forms give the same members:

* ``window``: one exchange by document; a descendant step is a running value over the document's nodes in reverse order (the
  nearest later start of a member lies before the node's end), child steps of one height share one grouped probe;
* ``joins``: semi-joins on parent ids and exploded ancestor lists; nothing is gathered by document, so one document may be as
  large as the whole input.
"""

from __future__ import annotations

from collections.abc import Iterable
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from treematch.functions.tables import materialize
from treematch.plans.pattern import CHILD, DESCENDANT, FOLLOWING, Node, Pattern

NARROW = ("doc_id", "node_id", "parent_id", "left_pos", "right_pos", "level", "ancestors")


def scan(nodes: DataFrame, p: Pattern, extra: Iterable[str] = ()) -> DataFrame:
    """Only nodes with a query label, only the columns that matching needs."""
    wanted = [*NARROW, "label", *(("value", "attrs") if p.root.needs_values else ()), *extra]
    df = nodes.select(*(c for c in wanted if c in nodes.columns))
    return df.where(F.col("label").isin(sorted(p.labels))) if p.labels is not None else df


def local_test(q: Node, p: Pattern) -> Column:
    test = F.lit(True) if q.label == "*" else F.col("label") == q.label
    if q.where is not None:
        test = test & F.coalesce(q.where(), F.lit(False))
    return test & (F.col("level") == 1) if p.anchored and q is p.root else test


def satisfied(q: Node, flag) -> Column:
    """The branch condition of ``q``; ``flag(child)`` is a branch's column. Optional branches always hold."""
    by_name = {c.name: c for c in q.children}

    def value(f) -> Column:
        if isinstance(f, str):
            return F.lit(True) if by_name[f].optional else flag(by_name[f])
        parts = [value(x) for x in f[1]]
        return reduce(lambda a, b: a | b, parts) if f[0] == "or" else reduce(lambda a, b: a & b, parts)

    return value(q.formula) if q.formula else reduce(lambda a, b: a & b, [value(c.name) for c in q.children], F.lit(True))


def step_descendant(nodes: DataFrame, member: Column, out: str) -> DataFrame:
    """Flag ``out``: the node has a descendant for which ``member`` holds."""
    later = Window.partitionBy("doc_id").orderBy(F.col("left_pos").desc()).rowsBetween(Window.unboundedPreceding, -1)
    return nodes.withColumn(out, F.coalesce(F.last(F.when(member, F.col("left_pos")), ignorenulls=True).over(later) < F.col("right_pos"), F.lit(False)))


def step_child(nodes: DataFrame, members: dict[str, Column]) -> DataFrame:
    """For each entry, a flag of that name: the node has a child for which the column holds. One probe for all."""
    some = reduce(lambda a, b: a | b, members.values())
    probe = nodes.where(some).groupBy(F.col("doc_id").alias("__doc"), F.col("parent_id").alias("__parent")).agg(*(F.max(m).alias(f"__f_{k}") for k, m in members.items()))
    joined = nodes.join(probe, (F.col("doc_id") == F.col("__doc")) & (F.col("node_id") == F.col("__parent")), "left")
    return joined.withColumns({k: F.coalesce(f"__f_{k}", F.lit(False)) for k in members}).drop("__doc", "__parent", *(f"__f_{k}" for k in members))


def _heights(p: Pattern) -> dict[str, int]:
    out: dict[str, int] = {}

    def up(n: Node) -> int:
        out[n.name] = 1 + max(map(up, n.children), default=-1)
        return out[n.name]

    up(p.root)
    return out


def flags(nodes: DataFrame, p: Pattern, prefix: bool = False) -> DataFrame:
    """``nodes`` with a boolean column ``m_<name>`` per query node (window form)."""
    df = scan(nodes, p).repartition("doc_id")
    height = _heights(p)
    for h in range(max(height.values()) + 1):
        now = [q for q in p.nodes if height[q.name] == h]
        df = df.withColumns({f"m_{q.name}": local_test(q, p) & satisfied(q, lambda c: F.col(f"f_{c.name}")) for q in now})
        above = [q for q in now if q is not p.root and not q.optional]
        for q in above:
            if q.axis == DESCENDANT:
                df = step_descendant(df, F.col(f"m_{q.name}"), f"f_{q.name}")
            elif q.axis == FOLLOWING:
                later = Window.partitionBy("doc_id", "parent_id").orderBy(F.col("left_pos").desc()).rowsBetween(Window.unboundedPreceding, -1)
                df = df.withColumn(f"f_{q.name}", F.coalesce(F.max(f"m_{q.name}").over(later), F.lit(False)))
        if children := {f"f_{q.name}": F.col(f"m_{q.name}") for q in above if q.axis == CHILD}:
            df = step_child(df, children)
    df = df.drop(*(c for c in df.columns if c.startswith("f_")))
    return with_prefix(df, p) if prefix else df


def with_prefix(df: DataFrame, p: Pattern) -> DataFrame:
    """Members that also have the path from the root above them."""
    before = Window.partitionBy("doc_id").orderBy("left_pos").rowsBetween(Window.unboundedPreceding, -1)
    layer = [p.root]
    while layer:
        pairs = [(q, c) for q in layer for c in q.children]
        for q, c in pairs:
            if c.axis == DESCENDANT:
                open_end = F.max(F.when(F.col(f"m_{q.name}"), F.col("right_pos"))).over(before)
                df = df.withColumn(f"m_{c.name}", F.col(f"m_{c.name}") & F.coalesce(open_end > F.col("left_pos"), F.lit(False)))
            elif c.axis == FOLLOWING:
                earlier = Window.partitionBy("doc_id", "parent_id").orderBy("left_pos").rowsBetween(Window.unboundedPreceding, -1)
                df = df.withColumn(f"m_{c.name}", F.col(f"m_{c.name}") & F.coalesce(F.max(f"m_{q.name}").over(earlier), F.lit(False)))
        if by_child := [(q, c) for q, c in pairs if c.axis == CHILD]:
            names = sorted({q.name for q, _ in by_child})
            some = reduce(lambda a, b: a | b, (F.col(f"m_{n}") for n in names))
            above = df.where(some).select(F.col("doc_id").alias("__doc"), F.col("node_id").alias("__parent"), *(F.col(f"m_{n}").alias(f"__f_{n}") for n in names))
            df = df.join(above, (F.col("doc_id") == F.col("__doc")) & (F.col("parent_id") == F.col("__parent")), "left")
            df = df.withColumns({f"m_{c.name}": F.col(f"m_{c.name}") & F.coalesce(f"__f_{q.name}", F.lit(False)) for q, c in by_child}).drop("__doc", "__parent", *(f"__f_{n}" for n in names))
        layer = [c for _, c in pairs]
    return df


def _probe(member: DataFrame, axis: str) -> DataFrame:
    """Ids of the nodes that have such a member as child or descendant."""
    up = F.col("parent_id") if axis == CHILD else F.explode("ancestors")
    return member.select(F.col("doc_id").alias("__doc"), up.alias("__parent")).distinct()


def by_joins(nodes: DataFrame, p: Pattern, prefix: bool = False) -> dict[str, DataFrame]:
    """Members per query node (semi-join form)."""
    if any(q.axis == FOLLOWING for q in p.nodes):
        raise ValueError("sibling steps need the window form")
    base, out = scan(nodes, p), {}
    narrow = [c for c in base.columns if c not in ("label", "value", "attrs")]
    for q in reversed(p.nodes):
        df = base.where(local_test(q, p))
        for c in q.children:
            if c.optional:
                continue
            probe = _probe(out[c.name], c.axis)
            same = (F.col("doc_id") == F.col("__doc")) & (F.col("node_id") == F.col("__parent"))
            if q.formula:
                df = df.join(probe, same, "left").withColumn(f"f_{c.name}", F.col("__parent").isNotNull()).drop("__doc", "__parent")
            else:
                df = df.join(probe, same, "left_semi")
        if q.formula:
            df = df.where(satisfied(q, lambda c: F.col(f"f_{c.name}")))
        out[q.name] = df.select(*narrow)
    if prefix:
        for q in p.nodes:
            above = out[q.name].select(F.col("doc_id").alias("__doc"), F.col("node_id").alias("__parent"))
            for c in q.children:
                if c.axis == CHILD:
                    out[c.name] = out[c.name].join(above, (F.col("doc_id") == F.col("__doc")) & (F.col("parent_id") == F.col("__parent")), "left_semi")
                else:
                    ups = out[c.name].select("doc_id", "node_id", F.explode("ancestors").alias("__up"))
                    held = ups.join(above, (F.col("doc_id") == F.col("__doc")) & (F.col("__up") == F.col("__parent")), "left_semi").select("doc_id", "node_id").distinct()
                    out[c.name] = out[c.name].join(held, ["doc_id", "node_id"], "left_semi")
    return out


class Members:
    """Members of all query nodes, by name."""

    def __init__(self, nodes: DataFrame, p: Pattern, engine: str = "window", prefix: bool = False, cut: bool = False):
        self.pattern, self.engine = p, engine
        if engine == "window":
            f = flags(nodes, p, prefix)
            some = reduce(lambda a, b: a | b, (F.col(f"m_{q.name}") for q in p.nodes))
            kept = f.where(some).drop("value", "attrs")
            self.flags = materialize(kept, "members") if cut else kept
            self._of = {q.name: self.flags.where(f"m_{q.name}").select(*(c for c in NARROW if c in kept.columns)) for q in p.nodes}
        elif engine == "joins":
            self._of = by_joins(nodes, p, prefix)
            if cut:
                self._of = {k: materialize(v, "members") for k, v in self._of.items()}
        else:
            raise ValueError(f"no such engine: {engine}")

    def of(self, name: str) -> DataFrame:
        return self._of[name]

    def long(self) -> DataFrame:
        """(doc_id, node_id, q) for every member."""
        return reduce(DataFrame.unionByName, (self.of(q.name).select("doc_id", "node_id", F.lit(q.name).alias("q")) for q in self.pattern.nodes))


def match_members(nodes: DataFrame, p: Pattern, engine: str = "window", prefix: bool = False) -> DataFrame:
    return Members(nodes, p, engine, prefix).long()
