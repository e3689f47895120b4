"""Storing nodes so that scans skip: partitions by label, sorted by document, label sets per document; several patterns over one scan."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treematch.functions.tables import materialize
from treematch.operators.enumerate import enumerate_pattern
from treematch.plans.pattern import Node, Pattern


def write_nodes(nodes: DataFrame, path: str) -> None:
    """One folder per label; files sorted by document and position, so a scan prunes by label and by document ranges."""
    nodes.repartition("label", "doc_id").sortWithinPartitions("label", "doc_id", "left_pos").write.partitionBy("label").parquet(path)


def read_nodes(spark, path: str) -> DataFrame:
    return spark.read.parquet(path)


def needed_labels(p: Pattern) -> set[str]:
    """Labels that any match must have in its document: mandatory nodes outside alternatives."""
    out: set[str] = set()

    def down(n: Node) -> None:
        if n.label != "*":
            out.add(n.label)
        parts = n.formula[1] if n.formula and n.formula[0] == "and" else None
        for c in n.children:
            if not c.optional and (n.formula is None or (parts and c.name in parts)):
                down(c)

    down(p.root)
    return out


def prune_scan(nodes: DataFrame, p: Pattern) -> DataFrame:
    """Nodes of the documents that have every needed label. The label test is one partial aggregate of a (document, label) projection."""
    need = sorted(needed_labels(p))
    have = nodes.where(F.col("label").isin(need)).groupBy("doc_id").agg(F.countDistinct("label").alias("__n")).where(F.col("__n") == len(need))
    return nodes.join(have.select("doc_id"), "doc_id", "left_semi")


def match_many(nodes: DataFrame, patterns: dict[str, Pattern]) -> DataFrame:
    """(pattern, doc_id, answer) for several patterns over one scan of their labels; an answer is its ids as text."""
    labels = [p.labels for p in patterns.values()]
    wanted = None if any(s is None for s in labels) else sorted(set().union(*labels))
    shared = materialize(nodes if wanted is None else nodes.where(F.col("label").isin(wanted)), "shared-scan")
    parts = []
    for name, p in patterns.items():
        found = enumerate_pattern(shared, p)
        text = F.concat_ws("|", *(F.coalesce(F.col(n.name).cast("string"), F.lit("")) for n in p.returned))
        parts.append(found.select(F.lit(name).alias("pattern"), "doc_id", text.alias("answer")))
    return reduce(DataFrame.unionByName, parts)


def with_values(tuples: DataFrame, nodes: DataFrame, column: str) -> DataFrame:
    """Adds the value of the nodes in ``column``; values are read only now."""
    v = nodes.select("doc_id", F.col("node_id").alias(column), F.col("value").alias(f"{column}_value"))
    return tuples.join(v, ["doc_id", column], "left")


def as_tree(tuples: DataFrame, above: str, below: str) -> DataFrame:
    """Nested output: per document and node of ``above``, the list of its ``below`` nodes."""
    return tuples.groupBy("doc_id", above).agg(F.array_sort(F.collect_set(below)).alias(below)).select("doc_id", F.struct(F.col(above).alias("id"), F.col(below).alias("children")).alias("tree"))


def round_trip(df: DataFrame, fmt: str) -> DataFrame:
    """``df`` (flat columns) written as JSON or CSV text and read back with its schema."""
    import uuid

    from treematch.functions.tables import tables_dir

    path = f"{tables_dir(df.sparkSession)}/{fmt}-{uuid.uuid4().hex}"
    df.write.format(fmt).save(path)
    return df.sparkSession.read.schema(df.schema).format(fmt).load(path)
