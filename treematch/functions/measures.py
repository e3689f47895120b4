"""Cost measures of the experiments, over the same nodes and patterns as the engines."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treematch.functions.tables import passing_tables, without_broadcasts, without_exchanges
from treematch.operators.baselines import _path_matches, alphabets, extended_labels, two_phase_paths
from treematch.operators.early import fragments
from treematch.operators.enumerate import count_matches, enumerate_pattern
from treematch.operators.members import Members, local_test, scan
from treematch.plans.pattern import Pattern


def _labelled(df: DataFrame, **columns) -> DataFrame:
    return df.select(*(F.lit(v).alias(k) for k, v in columns.items()), "*")


def scan_elements(nodes: DataFrame, p: Pattern) -> DataFrame:
    """Elements read: of all query labels (ours and the two-phase method) and of leaf labels only (the leaf-label method)."""
    counts = scan(nodes, p)
    leaves = {path[-1].label for path in p.paths()}
    in_leaf = F.lit(True) if "*" in leaves else F.col("label").isin(sorted(leaves))
    return counts.agg(F.count(F.lit(1)).alias("all_labels"), F.count_if(in_leaf).alias("leaf_labels"))


def bytes_per_element(nodes: DataFrame) -> DataFrame:
    """Bytes of a region code against those of an extended label (four a level)."""
    ext = extended_labels(nodes, alphabets(nodes))
    return ext.agg(F.lit(12).cast("long").alias("region_bytes"), F.round(F.avg(4 * F.size("ext_label")), 6).alias("extended_bytes"))


def path_matches(nodes: DataFrame, p: Pattern) -> DataFrame:
    """Per root-to-leaf path: exact listings, those that the two-phase method produces, and those in some full match."""
    base = scan(nodes, p)
    of = {q.name: base.where(local_test(q, p)) for q in p.nodes}
    full = enumerate_pattern(nodes, p.with_nodes(**{n.name: {"role": "return"} for n in p.nodes}))
    rows = []
    for k, (path, phase) in enumerate(two_phase_paths(nodes, p)):
        names = [n.name for n in path]
        exact = _path_matches(of, path).agg(F.count(F.lit(1)).alias("n_exact"))
        listed = phase.agg(F.count(F.lit(1)).alias("n_two_phase"))
        useful = full.select("doc_id", *names).distinct().agg(F.count(F.lit(1)).alias("n_useful"))
        one = exact.join(listed).join(useful)  # three single lines
        rows.append(_labelled(one, path="/".join(names), place=k))
    return reduce(DataFrame.unionByName, rows)


def match_counts(nodes: DataFrame, p: Pattern) -> DataFrame:
    """Full matches and tuples after roles."""
    full = count_matches(nodes, p).agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("full_matches"))
    return full.join(enumerate_pattern(nodes, p).agg(F.count(F.lit(1)).alias("tuples")))


def member_counts(nodes: DataFrame, p: Pattern) -> DataFrame:
    """Members per query node, bottom-up alone and with the prefix test."""
    plain = Members(nodes, p).long().groupBy("q").agg(F.count(F.lit(1)).alias("members"))
    both = Members(nodes, p, prefix=True).long().groupBy("q").agg(F.count(F.lit(1)).alias("with_prefix"))
    return plain.join(both, "q", "left").select("q", "members", F.coalesce("with_prefix", F.lit(0)).cast("long").alias("with_prefix"))


def replicate(nodes: DataFrame, copies: int) -> DataFrame:
    """Every document ``copies`` times, under ids of their own."""
    return nodes.withColumn("__c", F.explode(F.sequence(F.lit(0), F.lit(copies - 1)))).withColumn("doc_id", F.col("doc_id") * copies + F.col("__c")).drop("__c")


ROWS_AT_ONCE = 2_000_000


def scaled_counts(nodes: DataFrame, p: Pattern, method, scales: tuple[int, ...] = (1, 2, 3, 4, 5), stored: tuple | None = None, at_once: int = ROWS_AT_ONCE) -> DataFrame:
    """Answers over the documents times each scale. ``method`` runs over every copy of every scale, as many side by side as give about
    ``at_once`` scanned nodes; what a run has written is removed before the next, so disk follows one run, and nothing is broadcast for the size of a
    small file of many copies. ``stored``: labels that the method takes
    beside the nodes, copied like them."""
    spark = nodes.sparkSession
    total = sum(scales)
    copies = [(s, k) for s in scales for k in range(s)]
    side = max(1, at_once // max(1, scan(nodes, p).count()))
    tuples: dict[int, int] = {}
    for a in range(0, total, side):
        which = list(range(a, min(a + side, total)))
        spread = lambda df, which=which: df.withColumn("__c", F.explode(F.array(*map(F.lit, which)))).withColumn("doc_id", F.col("doc_id") * total + F.col("__c")).drop("__c")
        with passing_tables(spark), without_exchanges(spark), without_broadcasts(spark):
            more = ((stored[0], spread(stored[1])),) if stored else ()
            for r in method(spread(nodes), p, *more).groupBy(F.pmod("doc_id", F.lit(total)).alias("j")).agg(F.count(F.lit(1)).alias("n")).collect():
                scale = copies[r["j"]][0]
                tuples[scale] = tuples.get(scale, 0) + r["n"]
    return spark.createDataFrame(sorted(tuples.items()), "scale long, tuples long")


def role_outputs(nodes: DataFrame, patterns: dict[str, Pattern]) -> DataFrame:
    """Tuples of each pattern, to set output against time."""
    return reduce(DataFrame.unionByName, (_labelled(enumerate_pattern(nodes, p).agg(F.count(F.lit(1)).alias("tuples")), name=k) for k, p in patterns.items()))


def memory(nodes: DataFrame, p: Pattern, engine: str = "window") -> DataFrame:
    """Most members alive at once: all of the largest document, or those of the largest fragment with early emission."""
    held = Members(nodes, p, engine, prefix=True).long()
    where = fragments(nodes, p, engine).select("doc_id", "node_id", "frag_id")
    # Only members at or below the top branch node wait in a store.
    below = [n.name for n in p.top_branch().walk()]
    inside = held.where(F.col("q").isin(below)).join(where, ["doc_id", "node_id"])
    off = held.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")).agg(F.coalesce(F.max("n"), F.lit(0)).cast("long").alias("peak_off"))
    on = inside.where("frag_id > 0").groupBy("doc_id", "frag_id").agg(F.count(F.lit(1)).alias("n")).agg(F.coalesce(F.max("n"), F.lit(0)).cast("long").alias("peak_on"))
    return off.join(on)


def selectivity(nodes: DataFrame, p: Pattern) -> DataFrame:
    """Members against elements read."""
    read = scan(nodes, p).agg(F.count(F.lit(1)).alias("scanned"))
    held = Members(nodes, p, prefix=True).long().agg(F.count(F.lit(1)).alias("members"))
    return read.join(held).withColumn("share", F.round(F.col("members") / F.greatest(F.col("scanned"), F.lit(1)), 6))


def complexity(p: Pattern) -> tuple[int, int, int]:
    """(query nodes, most query nodes of one label, most children that they have together)."""
    labels: dict[str, list] = {}
    for n in p.nodes:
        labels.setdefault(n.label, []).append(n)
    return len(p.nodes), max(map(len, labels.values())), max(sum(len(n.children) for n in ns) for ns in labels.values())


def tree_complexity(nodes: DataFrame) -> DataFrame:
    """The figures of ``complexity`` for every tree, read as a pattern."""
    kids = nodes.groupBy("doc_id", F.col("parent_id").alias("node_id")).agg(F.count(F.lit(1)).alias("k"))
    labels = nodes.join(kids, ["doc_id", "node_id"], "left").groupBy("doc_id", "label").agg(F.count(F.lit(1)).alias("n"), F.sum(F.coalesce("k", F.lit(0))).alias("c"))
    return labels.groupBy("doc_id").agg(F.sum("n").alias("query_nodes"), F.max("n").alias("same_label"), F.max("c").alias("same_label_children"))


__all__ = ["tree_complexity", "replicate", "role_outputs", "scaled_counts", "bytes_per_element", "complexity", "match_counts", "member_counts", "memory", "path_matches", "scan_elements", "selectivity"]
