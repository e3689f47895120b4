"""Patterns whose nodes all return: one pass over each document, no join; blocks of whole documents, answers listed part by part."""

import random

import numpy as np
import pytest

from treematch.operators import baselines, early, onepass
from treematch.operators.enumerate import enumerate_members, enumerate_pattern
from treematch.operators.members import Members
from treematch.plans import workloads as W
from treematch.plans.carriers import stored
from treematch.plans.pattern import parse_path

SF = "/root/testdata/sf0.001"
PATTERNS = ("//a/b", "//a//b", "//a//a", "//a[./b]/c", "//a[.//b][./c]//a", "/a//b[./a]/c", "//a[./b//c][.//a/b]", "//a[./a/b]/a//c")


def tree(rng, n):
    """[label, left, right, level, parent] in pre-order."""
    rows, at = [], 0

    def grow(level, parent):
        nonlocal at
        at += 1
        k = len(rows)
        rows.append([rng.choice("abc"), at, 0, level, parent])
        while len(rows) < n and rng.random() < 0.6:
            grow(level + 1, k + 1)
        at += 1
        rows[k][2] = at

    grow(1, 0)
    return rows


def columns(trees, p, far=0):
    """Arrays of a block; ``far`` sets a document's ids that far off."""
    def bits(r):
        return sum(1 << k for k, q in enumerate(p.nodes) if q.label == r[0] and not (q is p.root and p.anchored and r[3] != 1))

    lines = [(d, far + k + 1, far + r[4] if r[4] else 0, far + r[1], far + r[2], bits(r)) for d, rows in trees for k, r in enumerate(rows)]
    return [np.array(c, np.int64) for c in zip(*[x for x in lines if x[-1]] or [(0,) * 6], strict=True)]


def by_navigation(trees, p, far=0):
    return sorted((d, *(far + x for x in t)) for d, rows in trees for t in baselines.navigate_document([(k + 1, r[0], r[1], r[2], r[3]) for k, r in enumerate(rows)], p))


def got(blocks, p):
    return sorted(t for b in blocks for part in onepass.listed(b, p) for t in zip(*(c.tolist() for c in part), strict=True))


def test_listings_are_those_of_navigation(monkeypatch):
    rng = random.Random(3)
    monkeypatch.setattr(onepass, "LISTED", 7)
    listings = 0
    for path in PATTERNS:
        p = parse_path(path)
        for far in (0, 2**60):  # ids that leave no room for a document's number
            trees = [(d, tree(rng, 25)) for d in range(0, 40, 2)]
            expected = by_navigation(trees, p, far)
            assert got([onepass.Block(*columns(trees, p, far))], p) == expected
            listings += len(expected)
    assert listings > 1000


def test_documents_are_whole_in_blocks(monkeypatch):
    rng = random.Random(4)
    p = parse_path("//a[./b]//c")
    trees = [(d, tree(rng, rng.choice((1, 5, 60)))) for d in range(60)]
    every = columns(trees, p)
    for rows, block in ((1, 10), (7, 10), (7, 1), (50, 20), (1000, 30), (3, 10_000)):
        monkeypatch.setattr(onepass, "BLOCK", block)
        batches = [[c[a : a + rows] for c in every] for a in range(0, len(every[0]), rows)]
        made = list(onepass.blocks(iter(batches)))
        assert [x for b in made for x in b.doc.tolist()] == every[0].tolist()
        assert len({x for b in made for x in set(b.doc.tolist())}) == sum(len(set(b.doc.tolist())) for b in made)
        assert got(made, p) == by_navigation(trees, p)


@pytest.mark.parametrize("k", ("a1", "a3", "t2"))
def test_no_join_and_one_exchange(spark, k):
    carrier, p = W.NINE[k]
    nodes = stored(carrier, spark, SF)
    out = enumerate_pattern(nodes, p)
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in plan and plan.count("Exchange") == 1
    expected = enumerate_members(Members(nodes, p), p)
    assert out.columns == expected.columns and out.count()
    assert sorted(map(tuple, out.collect())) == sorted(map(tuple, expected.collect()))


def test_other_forms_stay(spark, monkeypatch):
    nodes = stored("sites", spark, SF)
    for k in ("a_branch_tested", "a_branch_optional"):
        assert not onepass.takes(nodes, W.ROLES[k][1])
    assert not onepass.takes(nodes.drop("left_pos"), W.NINE["a1"][1])
    p = W.NINE["a3"][1]
    monkeypatch.setattr(early, "largest", lambda nodes: early.LARGE_DOCUMENT + 1)  # too large for a task
    assert "MapInPandas" not in enumerate_pattern(nodes, p)._jdf.queryExecution().executedPlan().toString()
