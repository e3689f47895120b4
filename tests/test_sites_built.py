"""Sites are built with one pass over each table, and the nodes are not sorted again in the order that numbered them."""

from treematch.plans.carriers import CARRIERS

SF = "/root/testdata/sf0.001"


def test_items_are_numbered_once(spark):
    plan = CARRIERS["sites"].build(spark, SF)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("l_linestatus") and sum("row_number() windowspecdefinition(l_orderkey" in line for line in plan.splitlines()) == 1
    assert "Union" in plan and plan.count("Generate explode") == 3


def test_a_carrier_is_sorted_twice_by_document(spark):
    """Once to number nodes and find what is above them, once backwards for their ends."""
    plan = CARRIERS["orders"].build(spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Sort [doc_id") + plan.count("Sort [o_orderkey") == 2
