"""Random trees and patterns: all engines against whole-tree navigation."""

import random

import pytest

from treematch.operators import baselines, early
from treematch.operators.enumerate import count_matches, enumerate_pattern
from treematch.operators.kernel import kernel_match, match_document
from treematch.plans.pattern import CHILD, DESCENDANT, GROUP, NONE, RETURN, Node, Pattern

COLUMNS = "doc_id long, node_id long, parent_id long, label string, left_pos long, right_pos long, level int, ancestors array<long>, value string, attrs map<string,string>"


def tree(rng, doc_id, size):
    rows, tick = [], 0
    stack = []

    def close():
        nonlocal tick
        tick += 1
        rows[stack.pop()][5] = tick

    for k in range(size):
        while stack and rng.random() < 0.45:
            close()
        if k and not stack:
            break
        tick += 1
        above = [rows[i][1] for i in stack]
        rows.append([doc_id, k + 1, above[-1] if above else 0, rng.choice("abc"), tick, 0, len(above) + 1, above, None, None])
        stack.append(len(rows) - 1)
    while stack:
        close()
    return [tuple(r) for r in rows]


def pattern(rng, optional=True, groups=True):
    n = 0

    def node(depth, axis):
        nonlocal n
        n += 1
        name = f"q{n}"
        children = tuple(node(depth + 1, rng.choice((CHILD, DESCENDANT))) for _ in range(rng.choice((0, 1, 1, 2)) if depth < 3 else 0))
        opt = optional and depth > 0 and rng.random() < 0.2
        return Node(name, rng.choice("abc*"), axis, role=RETURN, optional=opt, children=children)

    p = Pattern(node(0, DESCENDANT), anchored=rng.random() < 0.1)
    # Optional edges hang below returning nodes only (what a missing branch below a hidden node means is left open).
    roles = {}
    for q in p.nodes:
        keep = any(c.optional for c in q.children) or q.optional or rng.random() < 0.6
        roles[q.name] = RETURN if keep else NONE
    if all(r == NONE for r in roles.values()):
        roles[p.root.name] = RETURN
    p = p.with_nodes(**{k: {"role": r} for k, r in roles.items()})
    leaves = [q for q in p.nodes if not q.children and q.role == RETURN and (up := p.parent_of(q.name)) and up.role == RETURN]
    if groups and leaves and rng.random() < 0.3:
        p = p.with_nodes(**{leaves[0].name: {"role": GROUP}})
    return p


def plain(rows):
    return [(r[1], r[3], r[4], r[5], r[6]) for r in rows]


def texts(rows):
    return sorted(tuple(",".join(map(str, x)) if isinstance(x, tuple) else x for x in t) for t in rows) if all(None not in t for t in rows) else sorted(
        (tuple(",".join(map(str, x)) if isinstance(x, tuple) else x for x in t) for t in rows), key=str
    )


@pytest.mark.parametrize("seed", range(150))
def test_kernel(seed):
    rng = random.Random(seed)
    rows, p = tree(rng, 1, rng.randint(1, 40)), pattern(rng)
    want = sorted(baselines.navigate_document(plain(rows), p), key=str)
    for options in ({}, {"prefix": True}, {"early": True}, {"collapse": False}):
        got, m = match_document(plain(rows), p, **options)
        got = [tuple(",".join(map(str, x)) if isinstance(x, tuple) else x for x in t) for t in got]
        assert sorted(got, key=str) == want, (p, options)
        # Merged trees are paid for by pushes and new stacks; a visit may also find one tree again in each store it asks.
        assert m.counters.absorbed <= m.counters.pushed + m.counters.stacks + m.counters.scanned * sum(len(q.children) + 1 for q in p.nodes)


@pytest.fixture(scope="module")
def forest(spark):
    rng = random.Random(7)
    docs = {k: tree(rng, k, rng.randint(5, 60)) for k in range(30)}
    return docs, spark.createDataFrame([r for rows in docs.values() for r in rows], COLUMNS).cache()


@pytest.mark.parametrize("seed", range(6))
def test_relational(forest, seed):
    docs, nodes = forest
    p = pattern(random.Random(1000 + seed))
    want = sorted((str((k, *t)) for k, rows in docs.items() for t in baselines.navigate_document(plain(rows), p)))
    for engine in ("window", "joins"):
        assert sorted(str(tuple(r)) for r in enumerate_pattern(nodes, p, engine, prefix=bool(seed % 2)).collect()) == want, (p, engine)
    assert sorted(str(tuple(r)) for r in kernel_match(nodes, p).collect()) == want
    assert sorted(str(tuple(r)) for r in early.early_emit(nodes, p).collect()) == want


@pytest.mark.parametrize("seed", range(3))
def test_baselines_and_metamorphic(forest, seed):
    docs, nodes = forest
    p = pattern(random.Random(2000 + seed), optional=False, groups=False).with_nodes()
    full = p.with_nodes(**{n.name: {"role": RETURN} for n in p.nodes})
    want = sorted(str(tuple(r)) for r in enumerate_pattern(nodes, full).collect())
    for f in (baselines.path_join, baselines.holistic_two_phase, baselines.edge_joins, baselines.leaf_label_join):
        assert sorted(str(tuple(r)) for r in f(nodes, full).collect()) == want, (p, f)
    assert sum(int(r["n"]) for r in count_matches(nodes, full).collect()) == len(want)
    assert enumerate_pattern(nodes, full.relaxed()).count() >= len(want)
