"""Patterns as plain SQL over a NODES relation (doc_id, node_id, parent_id, label, level, size, value): one join per edge,
EXISTS for branches that return nothing. It shares no step with the engines and serves as their oracle."""

from __future__ import annotations

from treematch.plans.pattern import CHILD, FOLLOWING, GROUP, NONE, Node, Pattern


def _axis(n: Node, above: str, below: str) -> str:
    if n.axis == CHILD:
        return f"{below}.doc_id = {above}.doc_id AND {below}.parent_id = {above}.node_id"
    if n.axis == FOLLOWING:
        return f"{below}.doc_id = {above}.doc_id AND {below}.parent_id = {above}.parent_id AND {below}.node_id > {above}.node_id"
    return f"{below}.doc_id = {above}.doc_id AND {below}.node_id > {above}.node_id AND {below}.node_id < {above}.node_id + {above}.size"


def _tests(n: Node, q: str) -> list[str]:
    out = [] if n.label == "*" else [f"{q}.label = '{n.label}'"]
    if n.where is not None:
        if not n.where_sql:
            raise ValueError(f"{n.name}: no SQL for its predicate")
        out.append(f"({n.where_sql.replace('{q}', q)})")
    by_name = {c.name: c for c in n.children}

    def exists(c: Node) -> str:
        return "TRUE" if c.optional else f"EXISTS (SELECT 1 FROM nodes x_{c.name} WHERE {_axis(c, q, f'x_{c.name}')}{_and(_tests(c, f'x_{c.name}'))})"

    def formula(f) -> str:
        return exists(by_name[f]) if isinstance(f, str) else "(" + f" {f[0].upper()} ".join(map(formula, f[1])) + ")"

    if n.formula:
        out.append(formula(n.formula))
    else:
        out += [exists(c) for c in n.children if not c.optional]
    return out


def _and(tests: list[str]) -> str:
    return "".join(f" AND {t}" for t in tests)


def _relation(n: Node, top: str = "") -> str:
    """SELECT of the matches of ``n``: its place, and a column for each returning node from it down."""
    q = f"q_{n.name}"
    columns = [f"{q}.doc_id", f"{q}.node_id", f"{q}.parent_id", f"{q}.size"]
    if n.role != NONE:
        columns.append(f"{q}.node_id AS \"{n.name}\"")
    joins = []
    for c in n.children:
        if not c.returns:
            continue
        group = c
        while group.role == NONE:
            group = next(m for m in group.children if m.returns)
        if group.role == GROUP:
            inner = f"SELECT DISTINCT c.\"{group.name}\" FROM ({_relation_ids(c, group)}) c WHERE {_axis(c, q, 'c')}"
            columns.append(f"coalesce((SELECT string_agg(CAST(g.\"{group.name}\" AS VARCHAR), ',' ORDER BY g.\"{group.name}\") FROM ({inner}) g), '') AS \"{group.name}\"")
            continue
        joins.append(f"{'LEFT ' if c.optional else ''}JOIN ({_relation(c)}) c_{c.name} ON {_axis(c, q, f'c_{c.name}')}")
        columns += [f"c_{c.name}.\"{m.name}\"" for m in c.walk() if m.role != NONE]
    return f"SELECT {', '.join(columns)} FROM nodes {q} {' '.join(joins)} WHERE TRUE{top}{_and(_tests(n, q))}"


def _relation_ids(n: Node, group: Node) -> str:
    """Places of ``n`` with the ids of ``group`` below them."""
    q = f"g_{n.name}"
    if n is group:
        return f"SELECT {q}.doc_id, {q}.node_id, {q}.parent_id, {q}.size, {q}.node_id AS \"{group.name}\" FROM nodes {q} WHERE TRUE{_and(_tests(n, q))}"
    c = next(c for c in n.children if group in c.walk())
    return f"SELECT {q}.doc_id, {q}.node_id, {q}.parent_id, {q}.size, c.\"{group.name}\" FROM nodes {q} JOIN ({_relation_ids(c, group)}) c ON {_axis(c, q, 'c')} WHERE TRUE{_and(_tests(n, q))}"


def answer_sql(p: Pattern, nodes: str, ordered: bool = False) -> str:
    """``nodes`` is a WITH clause that defines ``nodes``. Columns: doc_id and the returning nodes (and pos)."""
    shown = ", ".join(["doc_id", *(f'"{n.name}"' for n in p.returned)])
    body = f"SELECT DISTINCT {shown} FROM ({_relation(p.root, ' AND q_' + p.root.name + '.level = 1' if p.anchored else '')})"
    if ordered:
        order = ", ".join(f'"{n.name}" NULLS FIRST' for n in p.returned)
        body = f"SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY {order}) AS pos FROM ({body})"
    return f"{nodes} {body}"


def members_sql(p: Pattern, nodes: str) -> str:
    parts = []
    for n in p.nodes:
        q = f"q_{n.name}"
        top = f" AND {q}.level = 1" if p.anchored and n is p.root else ""
        parts.append(f"SELECT {q}.doc_id, {q}.node_id, '{n.name}' AS q FROM nodes {q} WHERE TRUE{top}{_and(_tests(n, q))}")
    return f"{nodes} " + " UNION ALL ".join(parts)


def prefix_members_sql(p: Pattern, nodes: str) -> str:
    """Members that also have their path from the root: one CTE per query node, root first."""
    ctes, parts = [], []
    for n in p.nodes:
        q, above = f"q_{n.name}", p.parent_of(n.name)
        top = f" AND {q}.level = 1" if p.anchored and n is p.root else ""
        held = f" AND EXISTS (SELECT 1 FROM h_{above.name} a WHERE {_axis(n, 'a', q)})" if above else ""
        ctes.append(f"h_{n.name} AS (SELECT {q}.* FROM nodes {q} WHERE TRUE{top}{held}{_and(_tests(n, q))})")
        parts.append(f"SELECT doc_id, node_id, '{n.name}' AS q FROM h_{n.name}")
    return f"{nodes}, {', '.join(ctes)} " + " UNION ALL ".join(parts)
