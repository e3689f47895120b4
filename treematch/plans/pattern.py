"""Patterns: branching queries with child and descendant edges, optional edges, boolean branches and roles.

``parse_path("//a[b//c]/d")`` reads a path with bracketed branches; all nodes return unless roles are set. Names of query
nodes are their labels, numbered from the second use on (``b``, ``b2``); they name the output columns.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field, replace

from pyspark.sql import Column

RETURN, GROUP, NONE = "return", "group", "none"
CHILD, DESCENDANT, FOLLOWING = "child", "descendant", "following_sibling"


@dataclass(frozen=True)
class Node:
    """A query node, the edge that leads to it, and its branches."""

    name: str
    label: str
    axis: str = DESCENDANT
    role: str = RETURN
    optional: bool = False
    where: Callable[[], Column] | None = None
    where_sql: str | None = None
    children: tuple[Node, ...] = ()
    formula: tuple | None = None  # ("or" | "and", parts); parts are child names or formulas; None: all mandatory ones

    def walk(self) -> Iterator[Node]:
        yield self
        for c in self.children:
            yield from c.walk()

    @property
    def returns(self) -> bool:
        """Whether this node or one below it is part of the answer."""
        return any(n.role != NONE for n in self.walk())

    @property
    def existence_only(self) -> bool:
        return not self.returns

    @property
    def needs_values(self) -> bool:
        return any(n.where is not None for n in self.walk())


@dataclass(frozen=True)
class Pattern:
    root: Node
    anchored: bool = False
    text: str = field(default="", compare=False)

    def __post_init__(self):
        names = [n.name for n in self.root.walk()]
        if len(set(names)) != len(names):
            raise ValueError("query nodes' names must differ")
        for n in self.root.walk():
            if n.role == GROUP and any(m.role != NONE for c in n.children for m in c.walk()):
                raise ValueError(f"{n.name}: nothing may return below a group")
            if n.formula and {c.name for c in n.children} != set(_leaves(n.formula)):
                raise ValueError(f"{n.name}: the formula must name each branch once")
        if self.root.optional:
            raise ValueError("the root can't be optional")

    @property
    def nodes(self) -> list[Node]:
        return list(self.root.walk())

    @property
    def labels(self) -> set[str] | None:
        """Labels to scan; None when a wildcard needs them all."""
        found = {n.label for n in self.nodes}
        return None if "*" in found else found

    @property
    def returned(self) -> list[Node]:
        return [n for n in self.nodes if n.role != NONE]

    def node(self, name: str) -> Node:
        return next(n for n in self.nodes if n.name == name)

    def with_nodes(self, **changes: dict) -> Pattern:
        """Query nodes by name with fields replaced: ``p.with_nodes(b=dict(role="group"))``."""
        unknown = changes.keys() - {n.name for n in self.nodes}
        if unknown:
            raise KeyError(f"no such query nodes: {sorted(unknown)}")

        def rebuilt(n: Node) -> Node:
            return replace(n, children=tuple(map(rebuilt, n.children)), **changes.get(n.name, {}))

        return replace(self, root=rebuilt(self.root))

    def roles(self, returned: str = "", grouped: str = "") -> Pattern:
        """Only the named nodes return (names separated by blanks)."""
        kinds = {n: RETURN for n in returned.split()} | {n: GROUP for n in grouped.split()}
        return self.with_nodes(**{n.name: {"role": kinds.get(n.name, NONE)} for n in self.nodes} | {k: {"role": v} for k, v in kinds.items()})

    def relaxed(self) -> Pattern:
        """All child edges read as descendant edges."""
        return self.with_nodes(**{n.name: {"axis": DESCENDANT} for n in self.nodes if n.axis == CHILD})

    def return_core(self) -> Pattern:
        """The least sub-pattern that spans all returning nodes; branches off it are existence tests."""

        def cut(n: Node) -> Node:
            return replace(n, children=tuple(cut(c) for c in n.children if c.returns), formula=None)

        core = cut(self.root)
        while core.role == NONE and len(core.children) == 1:
            core = core.children[0]
        return Pattern(replace(core, axis=DESCENDANT, optional=False), text=self.text)

    def top_branch(self) -> Node:
        """The first node from the root with more than one branch, or the leaf of a path. An optional edge ends the way, and so does a
        child that leads to a group: its list belongs to one element above."""
        n = self.root
        while len(n.children) == 1 and not n.children[0].optional:
            first = n.children[0]
            while first.role == NONE and sum(c.returns for c in first.children) == 1:
                first = next(c for c in first.children if c.returns)
            if first.role == GROUP:
                break
            n = n.children[0]
        return n

    def paths(self) -> list[list[Node]]:
        """Root-to-leaf chains of query nodes."""
        out: list[list[Node]] = []

        def down(n: Node, above: list[Node]) -> None:
            here = [*above, n]
            if not n.children:
                out.append(here)
            for c in n.children:
                down(c, here)

        down(self.root, [])
        return out

    def parent_of(self, name: str) -> Node | None:
        return next((n for n in self.nodes if any(c.name == name for c in n.children)), None)


def _leaves(formula) -> list[str]:
    return [formula] if isinstance(formula, str) else [x for part in formula[1] for x in _leaves(part)]


_STEP = re.compile(r"(//|/|\./|\.//)?([A-Za-z_][\w-]*|\*)(\?)?")


def parse_path(text: str) -> Pattern:
    """``/a//b[./c/d][.//e]/f?``: a leading single slash anchors the root, brackets are branches, ``?`` makes the edge to
    a step optional. Branches joined by `` or `` in one bracket are alternatives."""
    used: dict[str, int] = {}
    at = 0

    def name(label: str) -> str:
        base = "any" if label == "*" else label.replace("-", "_")
        used[base] = used.get(base, 0) + 1
        return base if used[base] == 1 else f"{base}{used[base]}"

    def steps(inside: bool) -> Node:
        nonlocal at
        m = _STEP.match(text, at)
        if not m or not m[2]:
            raise ValueError(f"a step is expected at {at} of {text!r}")
        at = m.end()
        axis = DESCENDANT if (m[1] or "").endswith("//") else CHILD
        node = Node(name(m[2]), m[2], axis, optional=bool(m[3]))
        children: list[Node] = []
        formula: list = []
        while at < len(text) and text[at] == "[":
            at += 1
            options = [steps(True)]
            while text.startswith(" or ", at):
                at += 4
                options.append(steps(True))
            if at >= len(text) or text[at] != "]":
                raise ValueError(f"a bracket is open at {at} of {text!r}")
            at += 1
            children += options
            formula.append(options[0].name if len(options) == 1 else ("or", tuple(o.name for o in options)))
        if at < len(text) and text[at] == "/":
            child = steps(inside)
            children.append(child)
            formula.append(child.name)
        special = any(not isinstance(f, str) for f in formula)
        return replace(node, children=tuple(children), formula=("and", tuple(formula)) if special else None)

    root = steps(False)
    if at != len(text):
        raise ValueError(f"unread text at {at} of {text!r}")
    anchored = text.startswith("/") and not text.startswith("//")
    return Pattern(replace(root, axis=DESCENDANT), anchored, text)


def from_clauses(for_: str, where: tuple[str, ...] = (), let: tuple[str, ...] = (), return_: tuple[str, ...] = ()) -> Pattern:
    """A pattern from query clauses. The last step of ``for_`` returns; ``where`` branches (below it) are mandatory and not
    returned; ``let`` and ``return_`` branches are optional, their last steps grouped."""
    base = parse_path(for_)
    chain = [base.root]
    while chain[-1].children:
        if len(chain[-1].children) > 1:
            raise ValueError("for_ must be a path")
        chain.append(chain[-1].children[0])
    used = {n.name: 1 for n in chain}

    def fresh(n: Node) -> Node:
        base_name, k = n.name, used.get(n.name, 0) + 1
        used[n.name] = k
        return replace(n, name=base_name if k == 1 else f"{base_name}{k}", children=tuple(map(fresh, n.children)))

    def branch(text: str, role: str) -> Node:
        text = text.removeprefix(".")
        b = parse_path(text if text.startswith("/") else f"/{text}")

        def last(n: Node) -> Node:
            return replace(n, role=NONE if n.children else role, children=tuple(map(last, n.children)))

        axis = DESCENDANT if text.startswith("//") else CHILD
        return replace(fresh(last(b.root)), axis=axis, optional=role == GROUP)

    branches = [branch(t, NONE) for t in where] + [branch(t, GROUP) for t in (*let, *return_)]
    node = replace(chain[-1], role=RETURN, children=tuple(branches))
    for above in reversed(chain[:-1]):
        node = replace(above, role=NONE, children=(node,))
    return Pattern(node, base.anchored, for_)
