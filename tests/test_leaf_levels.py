"""Labels of leaves are decoded level by level where the alphabets bound the depth, and by lists elsewhere; answers are the same."""

import pytest
from pyspark.sql import functions as F

from treematch.operators import baselines
from treematch.operators.enumerate import enumerate_pattern
from treematch.plans import workloads as W
from treematch.plans.carriers import leaf_labels, stored, stored_labels
from treematch.plans.pattern import parse_path

SF = "/root/testdata/sf0.001"


def same(a, b):
    order = sorted(a.columns)
    return sorted(map(tuple, a.select(order).collect())) == sorted(map(tuple, b.select(order).collect()))


def plan(df):
    return df._jdf.queryExecution().optimizedPlan().toString()


def test_levels():
    assert baselines.levels({"": ["a"], "a": ["b", "c"], "b": ["c"]}) == [{"a"}, {"b", "c"}, {"c"}]
    assert baselines.levels({"": ["a"], "a": ["b"], "b": ["a"]}) is None
    assert baselines.levels({"": ["a"], "a": ["a"]}) is None and baselines.levels({}) == []


@pytest.mark.parametrize("k", ("a1", "a3"))
def test_no_list_grows(spark, k):
    carrier, p = W.NINE[k]
    nodes, labels = leaf_labels(carrier, spark, SF, p)
    out = baselines.leaf_label_join(nodes, p, labels)
    assert "lambda" not in plan(out)
    assert out.count() and same(out, enumerate_pattern(stored(carrier, spark, SF), p))


def test_labels_of_levels_are_those_of_lists(spark):
    alphabet, labelled = stored_labels("sites", spark, SF)
    steps = baselines.Steps(alphabet, baselines.levels(alphabet))
    names = {k: label for label, k in steps.code.items()}
    both = steps.decoded(labelled).withColumn("by_lists", baselines.decode(F.col("ext_label"), alphabet)).collect()
    assert len(both) == labelled.count()
    assert all([names[x] for x in r["labels"] if x is not None] == r["by_lists"] and r["by_lists"][-1] == r["label"] for r in both)


@pytest.mark.parametrize("path", ("//customer//*", "/site//order[./*]//returned", "//*/order/*", "//orders[.//urgent]//*//discount", "/orders//item", "//order//nothing", "//site[./region/nation]//credit"))
def test_wildcards_and_labels_that_are_not_there(spark, path):
    nodes, p = stored("sites", spark, SF), parse_path(path)
    assert same(baselines.leaf_label_join(nodes, p, stored_labels("sites", spark, SF)), enumerate_pattern(nodes, p))


def test_labels_below_themselves_take_lists(spark):
    p = W.NINE["t1"][1]
    nodes, labels = leaf_labels("pages", spark, SF, p)
    assert "lambda" in plan(baselines.leaf_label_join(nodes, p, labels))
