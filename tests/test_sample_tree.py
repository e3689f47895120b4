"""The worked examples on the sample tree, on the kernel and on both relational forms."""

import pytest

from treematch.operators import baselines, early, effects
from treematch.operators.enumerate import enumerate_pattern, with_pos
from treematch.operators.kernel import Counters, Element, Matcher, NestedStackStore, expand, match_document
from treematch.operators.members import Members, match_members
from treematch.plans.pattern import CHILD, DESCENDANT, parse_path

# name: (left, right, level, parent)
TREE = {
    "a1": (1, 30, 1, None), "a2": (2, 25, 2, "a1"), "a3": (3, 10, 3, "a2"), "b1": (4, 9, 4, "a3"), "d1": (5, 6, 5, "b1"), "c1": (7, 8, 5, "b1"),
    "b2": (11, 24, 3, "a2"), "a4": (12, 21, 4, "b2"), "b3": (13, 20, 5, "a4"), "d2": (14, 17, 6, "b3"), "d3": (15, 16, 7, "d2"), "c2": (18, 19, 6, "b3"),
    "c3": (22, 23, 4, "b2"), "b4": (26, 29, 2, "a1"), "d4": (27, 28, 3, "b4"),
}
IDS = {name: k + 1 for k, name in enumerate(TREE)}
NAMES = {v: k for k, v in IDS.items()}
ROWS = [(IDS[n], n[0], left, right, level) for n, (left, right, level, _) in TREE.items()]
FULL = "//a/b[.//d]/c"
SHOWN = {"a": "a", "b": "b", "d": "d", "c": "c"}


def named(rows):
    return [tuple(NAMES[x] for x in r) for r in rows]


def ancestors(name):
    up = TREE[name][3]
    return [] if up is None else [*ancestors(up), IDS[up]]


@pytest.fixture(scope="module")
def nodes(spark):
    rows = [(1, IDS[n], IDS.get(up, 0), n[0], left, right, level, ancestors(n), None, None) for n, (left, right, level, up) in TREE.items()]
    return spark.createDataFrame(rows, "doc_id long, node_id long, parent_id long, label string, left_pos long, right_pos long, level int, ancestors array<long>, value string, attrs map<string,string>").cache()


CASES = [
    ("//b//d", "", ["b1 d1", "b2 d2", "b2 d3", "b3 d2", "b3 d3", "b4 d4"]),
    ("//b//d", "d", ["d1", "d2", "d3", "d4"]),
    ("//a/b", "", ["a1 b4", "a2 b2", "a3 b1", "a4 b3"]),
    ("//a/b", "b", ["b1", "b2", "b3", "b4"]),
    (FULL, "d", ["d1", "d2", "d3"]),
    (FULL, "a b d", ["a2 b2 d2", "a2 b2 d3", "a3 b1 d1", "a4 b3 d2", "a4 b3 d3"]),
]


@pytest.mark.parametrize("text, roles, want", CASES)
def test_answers(nodes, text, roles, want):
    p = parse_path(text).roles(roles) if roles else parse_path(text)
    want = [tuple(x.split()) for x in want]
    for options in ({}, {"prefix": True}, {"early": True}):
        got = named(match_document(ROWS, p, **options)[0])
        assert sorted(got, key=lambda t: [IDS[x] for x in t]) == want
        if not options:
            assert got == want  # document order without a sort
    for engine in ("window", "joins"):
        for prefix in (False, True):
            got = with_pos(enumerate_pattern(nodes, p, engine, prefix)).orderBy("pos").collect()
            assert named(tuple(r)[1:-1] for r in got) == want
    assert sorted(named(tuple(r)[1:] for r in early.early_emit(nodes, p).collect()), key=lambda t: [IDS[x] for x in t]) == want
    assert named(baselines.navigate_document(ROWS, p)) == want


def test_members_and_pushes(nodes):
    p = parse_path(FULL)
    want = {"a": {"a2", "a3", "a4"}, "b": {"b1", "b2", "b3"}, "c": {"c1", "c2", "c3"}, "d": {"d1", "d2", "d3", "d4"}}
    for engine in ("window", "joins"):
        got = {}
        for r in match_members(nodes, p, engine).collect():
            got.setdefault(r["q"], set()).add(NAMES[r["node_id"]])
        assert got == want
    assert match_document(ROWS, p)[1].counters.pushed == 13


def element(name):
    left, right, level, _ = TREE[name]
    return Element(IDS[name], name[0], left, level, right)


def store_of(*names):
    s = NestedStackStore(Counters())
    for n in names:
        s.push(element(n))
    return s


def shape(stack):
    return [NAMES[e.node_id] for e in stack.elements], [shape(b) for b in stack.below]


def test_store_shapes():
    assert [shape(t) for t in store_of("d1", "d3", "d2", "d4").trees] == [(["d1"], []), (["d3", "d2"], []), (["d4"], [])]
    s = store_of("a3", "a4")
    assert [shape(t) for t in s.trees] == [(["a3"], []), (["a4"], [])]
    s.push(element("a2"))
    assert [shape(t) for t in s.trees] == [(["a2"], [(["a3"], []), (["a4"], [])])]
    b = store_of("b1", "b3", "b2")
    links = b.absorb(element("a2"), CHILD)
    assert [[NAMES[e.node_id] for e in expand(x, CHILD)] for x in links] == [["b2"]]
    assert [shape(t)[0] for t in b.trees] == [[]] and (b.trees[0].start, b.trees[0].end) == (4, 24)
    assert b.absorb(element("a1"), CHILD) == [] and len(b.absorb(element("a1"), DESCENDANT)) == 1


def test_existence_only_store_stays_small():
    p = parse_path("//b[.//d]").roles("b")
    with_, without = (match_document(ROWS, p, collapse=c)[1].counters for c in (True, False))
    assert with_.pushed == without.pushed and with_.peak <= without.peak and with_.edges < without.edges


def test_total_effects(nodes):
    a = nodes.where("label = 'a' and node_id in (2, 3, 8)")
    b = nodes.where("label = 'b' and node_id in (4, 7, 9)")
    assert {NAMES[r["node_id"]] for r in effects.total_effects(a, b, "child").collect()} == {"b1", "b2", "b3"}
    d = nodes.where("label = 'd'")
    two = nodes.where("node_id in (7, 9)")
    got = [NAMES[r["node_id"]] for r in effects.total_effects(two, d, "descendant").orderBy("left_pos").collect()]
    assert got == ["d2", "d3"]
    assert {NAMES[r["node_id"]] for r in effects.outermost(two).collect()} == {"b2"} == {NAMES[r["node_id"]] for r in effects.outermost_by_join(two).collect()}


def test_emission_points():
    p, out, at = parse_path(FULL), [], []
    m = Matcher(p, out.append, early=True)
    rights = []

    def close(right):
        name = NAMES[m.path[-1].node_id]
        before = len(out)
        m.close(right)
        if not any(s.trees for s in m.stores.values()) and (len(out) > before or name.startswith("b")):
            at.append(name)

    for node_id, label, left, right, level in ROWS:
        while rights and rights[-1] < left:
            close(rights.pop())
        m.open(Element(node_id, label, left, level))
        rights.append(right)
    while rights:
        close(rights.pop())
    assert at == ["b1", "b2", "b4"] and len(out) == 5


def test_path_listings(nodes):
    assert parse_path(FULL).top_branch().name == "b"
    per_path = [baselines.path_stack(nodes, baselines._single_path(parse_path(FULL), path)).count() for path in parse_path(FULL).paths()]
    assert per_path == [6, 3]


def test_bound_on_work():
    m = match_document(ROWS, parse_path(FULL))[1].counters
    assert m.absorbed <= m.pushed + m.stacks and m.scanned == len(ROWS)


def test_members_reject_unknown_engine(nodes):
    with pytest.raises(ValueError):
        Members(nodes, parse_path("//a"), "magic")
