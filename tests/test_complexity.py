"""Complexity figures: of the workloads' patterns by hand, of the trees of a table."""

from treematch import queries as registered
from treematch.functions import measures
from treematch.plans import workloads as W

SF = "/root/testdata/sf0.001"
# By hand: query nodes, most of one label, most children of one label's.
FIGURES = [
    ('b1', 4, 1, 2), ('b2', 4, 1, 3), ('b3', 4, 1, 3), ('a1', 5, 1, 2), ('a2', 6, 1, 2), ('a3', 4, 1, 2), ('t1', 6, 2, 2), ('t2', 6, 2, 2), ('t3', 4, 1, 2), ('x_heading', 3, 1, 2), ('x_nav', 6, 1, 2), ('x_repeated_label', 6, 3, 3), ('x_title', 6, 1, 2), ('x_nested', 3, 2, 2), ('x_list', 3, 1, 1), ('x_wildcard', 3, 1, 2), ('x_bold', 2, 2, 1), ('x_anchored', 4, 1, 2), ('x_empty', 3, 1, 2), ('x_replies', 2, 1, 1), ('x_sessions', 4, 1, 2), ('x_texts', 4, 1, 2),
]


def test_patterns():
    assert [(k, *measures.complexity(p)) for k, (_, p) in (W.NINE | W.MORE).items()] == FIGURES


def test_trees_are_read_from_a_table(spark):
    out = registered.queries()["measure_complexity"](spark, SF)
    assert "FileScan parquet" in out._jdf.queryExecution().executedPlan().toString() or "Scan parquet" in out._jdf.queryExecution().executedPlan().toString()
    threads = spark.read.parquet(f"{SF}/conversations.parquet")
    assert out.count() == threads.select("conv_id").distinct().count() and out.agg({"query_nodes": "sum"}).first()[0] == threads.count()
