"""Labelled trees as rows: the NODES schema, its structural predicates and the encoder that numbers nodes.

One row per node. ``node_id`` is the node's rank in pre-order (1 for the root), ``left_pos`` and ``right_pos`` count the tags
before the node's start and end tag, ``ancestors`` lists the ids from the root to the parent. Positions follow from
rank, level and subtree size: left = 2 * rank - level, right = left + 2 * size - 1.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

COLUMNS = ("doc_id", "node_id", "parent_id", "label", "left_pos", "right_pos", "level", "ancestors", "value", "attrs")
SCHEMA = "doc_id long, node_id long, parent_id long, label string, left_pos long, right_pos long, level int, ancestors array<long>, value string, attrs map<string,string>"


def is_ancestor(above: str, below: str) -> Column:
    """Whether the node of alias ``above`` contains the node of alias ``below`` (same document)."""
    return (F.col(f"{above}.left_pos") < F.col(f"{below}.left_pos")) & (F.col(f"{below}.left_pos") < F.col(f"{above}.right_pos"))


def is_parent(above: str, below: str) -> Column:
    return is_ancestor(above, below) & (F.col(f"{above}.level") + 1 == F.col(f"{below}.level"))


def encode(rows: DataFrame, order: list[str], depth: int) -> DataFrame:
    """NODES from ``rows`` (doc_id, label, level, value and the columns of ``order``, by which a document's rows stand in
    pre-order). One exchange by document and two sorts; ``depth`` bounds the levels.

    In pre-order the last node seen on a higher level is the ancestor there, and the next node on the same or a higher level
    ends the subtree; both are running values."""
    doc = Window.partitionBy("doc_id")
    up = doc.orderBy(*order)
    ranked = rows.withColumns({"node_id": F.row_number().over(up).cast("long"), "__n": F.count(F.lit(1)).over(doc)})
    before = up.rowsBetween(Window.unboundedPreceding, -1)  # in the order that numbered the nodes, so they aren't sorted again
    after = doc.orderBy(F.col("node_id").desc()).rowsBetween(Window.unboundedPreceding, -1)
    on = lambda k: F.when(F.col("level") == k, F.col("node_id"))
    seen = ranked.withColumns({f"__a{k}": F.last(on(k), ignorenulls=True).over(before) for k in range(1, depth)})
    seen = seen.withColumns({f"__b{k}": F.last(on(k), ignorenulls=True).over(after) for k in range(1, depth + 1)})
    chain = F.slice(F.array(*(F.col(f"__a{k}") for k in range(1, depth)), F.lit(None).cast("long")), F.lit(1), F.col("level") - 1)
    end = F.least(F.col("__n") + 1, *(F.when(F.col("level") >= k, F.col(f"__b{k}")) for k in range(1, depth + 1)))
    left = 2 * F.col("node_id") - F.col("level")
    return seen.select(
        F.col("doc_id").cast("long"), "node_id", F.coalesce(F.element_at(F.when(F.size(chain) > 0, chain), -1), F.lit(0)).cast("long").alias("parent_id"), "label",
        left.alias("left_pos"), (left + 2 * (end - F.col("node_id")) - 1).alias("right_pos"), F.col("level").cast("int"), chain.alias("ancestors"),
        "value", (F.col("attrs") if "attrs" in rows.columns else F.lit(None).cast("map<string,string>")).alias("attrs"),
    )


def post_order(nodes: DataFrame) -> DataFrame:
    """Rank of every node by its end tag, per document."""
    return nodes.select("doc_id", "node_id", "label", F.row_number().over(Window.partitionBy("doc_id").orderBy("right_pos")).cast("long").alias("post_rank"))


def tree_statistics(nodes: DataFrame) -> DataFrame:
    return nodes.agg(
        F.countDistinct("doc_id").alias("n_docs"), F.count(F.lit(1)).alias("n_nodes"), F.countDistinct("label").alias("n_labels"), F.max("level").cast("long").alias("max_depth"), F.round(F.avg("level"), 6).alias("avg_depth")
    )
