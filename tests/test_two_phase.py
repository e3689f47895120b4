"""The two-phase method's first phase is one pass over documents that fit a task; joins are for those that don't, and for nodes without positions."""

import os

import pytest

from treematch.functions import tables
from treematch.operators import baselines, early
from treematch.operators.enumerate import enumerate_pattern
from treematch.plans import workloads as W
from treematch.plans.carriers import stored
from treematch.plans.pattern import FOLLOWING, Node, Pattern

SF = "/root/testdata/sf0.001"


def held(spark):
    return set(os.listdir(tables.tables_dir(spark).removeprefix("file://")))


def same(a, b):
    order = sorted(a.columns)
    return sorted(map(tuple, a.select(order).collect())) == sorted(map(tuple, b.select(order).collect()))


def test_first_phase_is_one_table(spark):
    for k in ("a2", "b2", "t2"):
        carrier, p = W.NINE[k]
        nodes = stored(carrier, spark, SF)
        expected, before = enumerate_pattern(nodes, p), held(spark)
        out = baselines.holistic_two_phase(nodes, p)
        assert len(held(spark) - before) == 1
        assert same(out, expected) and expected.count()


def test_large_documents_and_no_positions_take_joins(spark, monkeypatch):
    carrier, p = W.NINE["a2"]
    nodes = stored(carrier, spark, SF)
    expected = enumerate_pattern(nodes, p)
    assert same(baselines.holistic_two_phase(nodes.drop("left_pos", "right_pos"), p), expected)
    monkeypatch.setattr(early, "largest", lambda nodes: early.LARGE_DOCUMENT + 1)
    assert same(baselines.holistic_two_phase(nodes, p), expected)


def test_sibling_steps_have_no_two_phase_form(spark):
    with pytest.raises(ValueError):
        baselines.holistic_two_phase(stored("pages", spark, SF), Pattern(Node("h1", "h1", children=(Node("p", "p", FOLLOWING),))))
