import pytest

from treematch.operators.layout import needed_labels
from treematch.functions.measures import complexity
from treematch.plans.pattern import CHILD, DESCENDANT, GROUP, NONE, RETURN, Node, Pattern, from_clauses, parse_path


def test_parse():
    p = parse_path("/a//b[./c/d][.//e or ./f]/g?")
    assert p.anchored and [(n.name, n.axis) for n in p.nodes] == [("a", DESCENDANT), ("b", DESCENDANT), ("c", CHILD), ("d", CHILD), ("e", DESCENDANT), ("f", CHILD), ("g", CHILD)]
    assert p.node("g").optional and p.node("b").formula == ("and", ("c", ("or", ("e", "f")), "g"))
    assert [n.name for n in parse_path("//p//p//*/*").nodes] == ["p", "p2", "any", "any2"]
    for bad in ("//a[b", "//", "//a]", "//a[./b]]"):
        with pytest.raises(ValueError):
            parse_path(bad)


def test_rules():
    p = parse_path("//a[./b]/c")
    assert [n.role for n in p.roles("c").nodes] == [NONE, NONE, RETURN]
    assert p.roles("c").return_core().root.name == "c"
    assert p.node("b").role == RETURN and p.roles("a c").node("b").existence_only
    with pytest.raises(ValueError):
        Pattern(Node("a", "a", role=GROUP, children=(Node("b", "b"),)))
    with pytest.raises(ValueError):
        Pattern(Node("a", "a", children=(Node("a", "b"),)))
    with pytest.raises(KeyError):
        p.with_nodes(z={"role": NONE})
    assert p.top_branch().name == "a" and parse_path("//a/b//c").top_branch().name == "c"
    assert complexity(parse_path("//p[./b]//p//b[./br]/p")) == (6, 3, 3)
    assert needed_labels(parse_path("//a[./b or ./c]/d?")) == {"a"}


def test_clauses():
    p = from_clauses("//a/b", where=("./c//d",), return_=(".//e", "f"))
    assert [(n.name, n.role, n.optional) for n in p.nodes] == [("a", NONE, False), ("b", RETURN, False), ("c", NONE, False), ("d", NONE, False), ("e", GROUP, True), ("f", GROUP, True)]
    assert p.node("e").axis == DESCENDANT and p.node("f").axis == CHILD
