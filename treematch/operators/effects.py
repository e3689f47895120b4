"""From matched nodes to those they lead to: single steps, outermost nodes, and set-at-a-time effects without duplicates."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from treematch.plans.pattern import CHILD, FOLLOWING

_KEEP = ("left_pos", "right_pos", "ancestors")


def outermost(nodes: DataFrame, *within: str) -> DataFrame:
    """Nodes of the set that no other one of it contains, per document and the columns of ``within``."""
    before = Window.partitionBy("doc_id", *within).orderBy("left_pos").rowsBetween(Window.unboundedPreceding, -1)
    return nodes.withColumn("__open", F.max("right_pos").over(before)).where("__open is null or __open < left_pos").drop("__open")


def outermost_by_join(nodes: DataFrame, *within: str) -> DataFrame:
    """The same by an anti-join on ancestor lists, for sets of any size."""
    keys = ["doc_id", *within]
    up = nodes.select(*keys, "node_id", F.explode("ancestors").alias("__up"))
    have = nodes.select(*keys, F.col("node_id").alias("__up"))
    covered = up.join(have, [*keys, "__up"], "left_semi").select(*keys, "node_id").distinct()
    return nodes.join(covered, [*keys, "node_id"], "left_anti")


def point_child(above: DataFrame, below: DataFrame) -> DataFrame:
    """(doc_id, e, m) for every m of ``below`` that is a child of an e of ``above``."""
    e = above.select("doc_id", F.col("node_id").alias("e"))
    return below.select("doc_id", F.col("parent_id").alias("e"), F.col("node_id").alias("m")).join(e, ["doc_id", "e"])


def point_descendant(above: DataFrame, below: DataFrame) -> DataFrame:
    """(doc_id, e, m) for every m of ``below`` that is a descendant of an e of ``above``."""
    e = above.select("doc_id", F.col("node_id").alias("e"))
    return below.select("doc_id", F.explode("ancestors").alias("e"), F.col("node_id").alias("m")).join(e, ["doc_id", "e"])


def total_effects(above: DataFrame, below: DataFrame, axis: str) -> DataFrame:
    """The nodes of ``below`` that some node of ``above`` leads to, each once, with no distinct: a child has one
    parent, and of nested nodes only the outermost is asked for descendants, so at most one of them holds a node."""
    if axis == CHILD:
        return below.join(above.select("doc_id", F.col("node_id").alias("parent_id")), ["doc_id", "parent_id"], "left_semi")
    tops = outermost(above).select("doc_id", F.col("left_pos").alias("__l"), F.col("right_pos").alias("__r"))
    marks = below.select("*", F.lit(None).cast("long").alias("__end")).unionByName(
        tops.select("doc_id", F.col("__l").alias("left_pos"), F.col("__r").alias("__end")), allowMissingColumns=True
    )
    # A node that is itself a top stands after its own mark of the same position, which must not count for it.
    order = Window.partitionBy("doc_id").orderBy("left_pos", F.col("__end").asc_nulls_first()).rowsBetween(Window.unboundedPreceding, -1)
    owned = marks.withColumn("__open", F.last("__end", ignorenulls=True).over(order)).where("node_id is not null and __open > left_pos")
    return owned.drop("__end", "__open")


def total_effects_sorted(above: DataFrame, below: DataFrame) -> DataFrame:
    """The plain way for child steps: all pairs, duplicates removed, then sorted."""
    return point_child(above, below).select("doc_id", F.col("m").alias("node_id")).distinct().orderBy("doc_id", "node_id")


def hop(reached: DataFrame, below: DataFrame, axis: str, single: bool, engine: str) -> DataFrame:
    """Per anchor (column __a), from the nodes reached to those of ``below`` that they lead to, each once. ``single`` says that an anchor
    has one node reached, so none is nested."""
    keep = [c for c in _KEEP if c in below.columns]
    if axis == CHILD:
        e = reached.select("doc_id", "__a", F.col("node_id").alias("parent_id"))
        return below.select("doc_id", "node_id", "parent_id", *keep).join(e, ["doc_id", "parent_id"]).select("doc_id", "__a", "node_id", "parent_id", *keep)
    if axis == FOLLOWING:
        first = reached.groupBy("doc_id", "__a", "parent_id").agg(F.min("left_pos").alias("__l"))
        return below.select("doc_id", "node_id", "parent_id", *keep).join(first, ["doc_id", "parent_id"]).where("left_pos > __l").select("doc_id", "__a", "node_id", "parent_id", *keep)
    tops = reached if single else (outermost if engine == "window" else outermost_by_join)(reached, "__a")
    e = tops.select("doc_id", "__a", F.col("node_id").alias("__up"))
    ups = below.select("doc_id", "node_id", "parent_id", *keep, F.explode("ancestors").alias("__up"))
    return ups.join(e, ["doc_id", "__up"]).select("doc_id", "__a", "node_id", "parent_id", *keep)
