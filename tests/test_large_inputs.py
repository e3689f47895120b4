"""What keeps disk small: scales run by run, labels by one exchange, tables and exchange files that go when they aren't needed."""

import os

from treematch.functions import measures, tables
from treematch.operators import baselines
from treematch.operators.enumerate import enumerate_pattern
from treematch.plans import workloads as W
from treematch.plans.carriers import stored, stored_labels

SF = "/root/testdata/sf0.001"


def held(spark):
    root = tables.tables_dir(spark).removeprefix("file://")
    return set(os.listdir(root)) if os.path.isdir(root) else set()


def test_scales_leave_no_tables(spark):
    carrier, p = W.NINE["a2"]
    nodes, labels = stored(carrier, spark, SF), stored_labels(carrier, spark, SF)
    one, before = enumerate_pattern(nodes, p).count(), held(spark)
    for method, more in ((enumerate_pattern, None), (baselines.leaf_label_join, labels)):
        before = held(spark)
        out = measures.scaled_counts(nodes, p, method, (1, 2), stored=more, at_once=1)
        assert {r["scale"]: r["tuples"] for r in out.collect()} == {1: one, 2: 2 * one}
        assert held(spark) == before


def test_labels_take_one_exchange(spark):
    nodes = stored("sites", spark, SF)
    plan = baselines.extended_labels(nodes, baselines.alphabets(nodes))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1 and "Generate" not in plan
    answer = baselines.leaf_label_join(nodes, W.NINE["a1"][1], stored_labels("sites", spark, SF))._jdf.queryExecution().executedPlan().toString()
    assert answer.count("SortMergeJoin") + answer.count("BroadcastHashJoin") == 1  # of the two paths; numbers of nodes need none
