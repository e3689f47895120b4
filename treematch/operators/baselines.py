"""The methods that the matcher is compared with, and plain controls. All give the same answers."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import replace
from functools import partial

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from treematch.functions.tables import materialize, without_exchanges
from treematch.operators.early import engine_for
from treematch.operators.enumerate import enumerate_pattern
from treematch.operators.members import Members, local_test, scan
from treematch.plans.pattern import CHILD, FOLLOWING, GROUP, NONE, RETURN, Node, Pattern


def _all_return(p: Pattern) -> Pattern:
    return p.with_nodes(**{n.name: {"role": RETURN} for n in p.nodes})


def _single_path(p: Pattern, path: list[Node]) -> Pattern:
    node = replace(path[-1], children=(), formula=None, optional=False, role=RETURN)
    for above in reversed(path[:-1]):
        node = replace(above, children=(node,), formula=None, optional=False, role=RETURN)
    return Pattern(node, p.anchored)


def _edge(above: DataFrame, below: DataFrame, up: str, c: Node) -> DataFrame:
    """Extends ``above`` (which has the column ``up``) by the node of ``c``."""
    if c.axis == CHILD:
        pairs = below.select("doc_id", F.col("parent_id").alias(up), F.col("node_id").alias(c.name))
    else:
        pairs = below.select("doc_id", F.explode("ancestors").alias(up), F.col("node_id").alias(c.name))
    return above.join(pairs, ["doc_id", up])


def _path_matches(members: dict[str, DataFrame], path: list[Node]) -> DataFrame:
    """Full listings of one path from given candidates, leaf to root."""
    leaf = path[-1]
    out = members[leaf.name].select("doc_id", F.col("node_id").alias(leaf.name), "parent_id", "ancestors")
    for c, q in zip(reversed(path), reversed(path[:-1]), strict=False):
        up = F.col("parent_id") if c.axis == CHILD else F.explode("ancestors")
        have = members[q.name].select("doc_id", F.col("node_id").alias(q.name), F.col("parent_id").alias("__p"), F.col("ancestors").alias("__a"))
        out = out.select("*", up.alias(q.name)).drop("parent_id", "ancestors").join(have, ["doc_id", q.name]).withColumnsRenamed({"__p": "parent_id", "__a": "ancestors"})
    return out.select("doc_id", *(n.name for n in path))


def path_stack(nodes: DataFrame, p: Pattern) -> DataFrame:
    """A linear pattern top-down: elements that have their prefix above them, then listings from the leaf upward."""
    paths = p.paths()
    if len(paths) != 1:
        raise ValueError("one path is expected; path_join takes branching patterns")
    base = scan(nodes, p)
    held: dict[str, DataFrame] = {}
    for q, above in zip(paths[0], [None, *paths[0]], strict=False):
        df = base.where(local_test(q, p))
        if above is not None:
            ids = held[above.name].select("doc_id", F.col("node_id").alias("__up"))
            if q.axis == CHILD:
                df = df.join(ids.withColumnRenamed("__up", "parent_id"), ["doc_id", "parent_id"], "left_semi")
            else:
                have = df.select("doc_id", "node_id", F.explode("ancestors").alias("__up")).join(ids, ["doc_id", "__up"], "left_semi").select("doc_id", "node_id").distinct()
                df = df.join(have, ["doc_id", "node_id"], "left_semi")
        held[q.name] = df
    return _path_matches(held, paths[0])


def _project(full: DataFrame, p: Pattern) -> DataFrame:
    """The returning columns; a distinct only where a node is dropped."""
    out = full.select("doc_id", *(n.name for n in p.returned))
    return out if all(n.role == RETURN for n in p.nodes) else out.distinct()


def _merge_paths(relations: list[tuple[list[Node], DataFrame]]) -> DataFrame:
    out, seen = None, set()
    for path, rel in relations:
        names = {n.name for n in path}
        out = rel if out is None else out.join(rel, ["doc_id", *sorted(names & seen)])
        seen |= names
    return out


def path_join(nodes: DataFrame, p: Pattern) -> DataFrame:
    """Every root-to-leaf path matched alone, then joined; nothing looks ahead over branches."""
    return _project(_merge_paths([(path, path_stack(nodes, _single_path(p, path))) for path in p.paths()]), p)


def two_phase_paths(nodes: DataFrame, p: Pattern) -> list[tuple[list[Node], DataFrame]]:
    """First phase: listings per path of elements that have all branches below them when child edges are read as descendant edges. Members come of
    one pass over each document, and of joins where a document is too large for a task or has no positions."""
    if any(q.axis == FOLLOWING for q in p.nodes):
        raise ValueError("sibling steps have no two-phase form")
    relaxed = Members(nodes, p.relaxed(), engine_for(scan(nodes, p)), prefix=True, cut=True)
    members = {q.name: relaxed.of(q.name).select("doc_id", "node_id", "parent_id", "ancestors") for q in p.nodes}
    return [(path, _path_matches(members, path)) for path in p.paths()]


def holistic_two_phase(nodes: DataFrame, p: Pattern) -> DataFrame:
    """Path listings with lookahead, then a merge-join of the paths."""
    return _project(_merge_paths(two_phase_paths(nodes, p)), p)


def edge_joins(nodes: DataFrame, p: Pattern) -> DataFrame:
    """One join per edge over the label lists; full matches, then the projection."""
    base = scan(nodes, p)
    of = {q.name: base.where(local_test(q, p)) for q in p.nodes}
    out = of[p.root.name].select("doc_id", F.col("node_id").alias(p.root.name))
    for q in p.nodes:
        for c in q.children:
            out = _edge(out, of[c.name], q.name, c)
    return _project(out, p)


def post_process(nodes: DataFrame, p: Pattern) -> DataFrame:
    """Roles by afterthought: all nodes listed, then distinct, sort and group over the full listings."""
    full = enumerate_pattern(nodes, _all_return(p))
    groups = [n.name for n in p.returned if n.role == GROUP]
    keys = ["doc_id", *(n.name for n in p.returned if n.role != GROUP)]
    flat = full.select(*keys, *groups).distinct()
    if groups:
        flat = flat.groupBy(*keys).agg(*(F.concat_ws(",", F.transform(F.array_sort(F.collect_set(g)), lambda x: x.cast("string"))).alias(g) for g in groups))
    return flat.orderBy(*(F.col(k).asc_nulls_first() for k in keys)).select("doc_id", *(n.name for n in p.returned))


def outer_join_optional(nodes: DataFrame, p: Pattern) -> DataFrame:
    """Optional edges by outer-joining whole path relations to the listings of the mandatory part."""

    def mandatory(n: Node) -> Node:
        return replace(n, children=tuple(mandatory(c) for c in n.children if not c.optional), formula=None)

    core = Pattern(replace(mandatory(p.root)), p.anchored)
    out = edge_joins(nodes, _all_return(core))
    present = {n.name for n in core.nodes}

    def attach(n: Node, out: DataFrame) -> DataFrame:
        for c in n.children:
            if c.optional:
                whole = Pattern(replace(mandatory(c), optional=False, axis="descendant"))
                below = edge_joins(nodes, _all_return(whole))
                pairs = _edge(scan(nodes, p).where(local_test(n, p)).select("doc_id", F.col("node_id").alias(n.name)), scan(nodes, p).where(local_test(c, p)), n.name, c)
                out = out.join(pairs.join(below, ["doc_id", c.name]), ["doc_id", n.name], "left")
                present.update(m.name for m in whole.nodes)
            out = attach(c, out)
        return out

    return _project(attach(p.root, out), p)


# -- leaf labels ------------------------------------------------------------------------------------------------------


MOST_PAIRS = 100_000


def _under(nodes: DataFrame) -> DataFrame:
    """(doc_id, node_id, parent_id, label, level) with ``above``, the parent's label, empty at roots. One exchange by document, no join: in pre-order the
    last node on the level above is the parent."""
    depth = nodes.agg(F.max("level")).first()[0] or 1
    before = Window.partitionBy("doc_id").orderBy("node_id").rowsBetween(Window.unboundedPreceding, -1)
    on = [F.last(F.when(F.col("level") == k, F.col("label")), ignorenulls=True).over(before) for k in range(1, depth)]
    narrow = nodes.select("doc_id", "node_id", "parent_id", "label", "level").repartition("doc_id")
    return narrow.withColumn("above", F.coalesce(F.get(F.array(F.lit(""), *on), F.col("level") - 1), F.lit("")))


def alphabets(nodes: DataFrame) -> dict[str, list[str]]:
    """Child labels of every parent label, sorted; the empty label stands above roots. Its size should be the schema's: more than
    ``MOST_PAIRS`` (parent label, child label) pairs are an error, so that nothing unbounded is collected."""
    pairs = _under(nodes).select("above", "label").distinct()
    out: dict[str, list[str]] = {}
    with without_exchanges(nodes.sparkSession):
        rows = pairs.limit(MOST_PAIRS + 1).collect()
    for k, r in enumerate(rows):
        if k == MOST_PAIRS:
            raise ValueError(f"more than {MOST_PAIRS} pairs of labels; this method needs a schema")
        out.setdefault(r["above"], []).append(r["label"])
    return {k: sorted(v) for k, v in out.items()}


def extended_labels(nodes: DataFrame, alphabet: dict[str, list[str]]) -> DataFrame:
    """(doc_id, node_id, label, ext_label, ids): one integer per level, and the numbers of the nodes that its prefixes stand for. A child's integer is
    the smallest above its left sibling's that leaves the child label's index when divided by the number of labels its parent may have; as a running
    sum over siblings. One exchange by document."""
    lines = [(a, c, k, len(cs)) for a, cs in alphabet.items() for k, c in enumerate(cs)]
    table = nodes.sparkSession.createDataFrame(lines, "above string, label string, i long, k long")
    indexed = _under(nodes).join(F.broadcast(table), ["above", "label"])
    siblings = Window.partitionBy("doc_id", "parent_id").orderBy("node_id")
    step = F.coalesce(F.pmod(F.col("i") - F.lag("i").over(siblings) - 1, F.col("k")) + 1, F.col("i"))
    own = indexed.withColumn("step", step).withColumn("x", F.sum("step").over(siblings.rowsBetween(Window.unboundedPreceding, 0)).cast("int"))
    depth = max(1, nodes.agg(F.max("level")).first()[0] or 1)
    upto = Window.partitionBy("doc_id").orderBy("node_id").rowsBetween(Window.unboundedPreceding, 0)
    chain = lambda c: F.slice(F.array(*(F.last(F.when(F.col("level") == k, F.col(c)), ignorenulls=True).over(upto) for k in range(1, depth + 1))), F.lit(1), F.col("level"))
    return own.select("doc_id", "node_id", "label", chain("x").alias("ext_label"), chain("node_id").alias("ids"))


def decode(ext_label, alphabet: dict[str, list[str]]):
    """The labels on the path from the root, from an extended label alone."""
    children = F.create_map(*(x for a, cs in alphabet.items() for x in (F.lit(a), F.array(*map(F.lit, cs)))))

    def step(path, x):
        options = children[F.coalesce(F.try_element_at(path, F.lit(-1)), F.lit(""))]
        return F.concat(path, F.array(F.element_at(options, F.pmod(x, F.size(options)) + 1)))

    return F.aggregate(ext_label, F.array().cast("array<string>"), step)


def _label_at(q: Node, at: Column) -> Column:
    return F.lit(True) if q.label == "*" else F.try_element_at("labels", at) == q.label


def levels(alphabet: dict[str, list[str]]) -> list[set[str]] | None:
    """The labels that may stand on each level, as the alphabets have it; none where a label may stand below itself."""
    out, now = [], {""}
    while now := {c for a in now for c in alphabet.get(a, ())}:
        out.append(now)
        if len(out) > len(alphabet):
            return None
    return out


class Steps:
    """``decode`` level by level, with labels as numbers, where the alphabets bound the depth: plain expressions, no list grows."""

    def __init__(self, alphabet: dict[str, list[str]], may: list[set[str]]):
        self.alphabet, self.may = alphabet, may
        self.code = {label: k for k, label in enumerate(["", *sorted(set().union(*may) - {""})])}

    def decoded(self, rel: DataFrame) -> DataFrame:
        """``rel`` with ``labels``, the label on each level, null below the element."""
        children = [[self.code[c] for c in self.alphabet.get(a, ())] for a in self.code]
        first = [sum(map(len, children[:k])) for k in range(len(children))]
        table = lambda xs: F.array(*(F.lit(x) for x in xs))
        flat, starts, sizes = table([c for cs in children for c in cs]), table(first), table([max(1, len(cs)) for cs in children])
        for k in range(len(self.may)):
            above = F.col(f"__l{k}") if k else F.lit(0)
            x = F.get("ext_label", F.lit(k))
            rel = rel.withColumn(f"__l{k + 1}", F.when(x.isNotNull(), F.get(flat, F.get(starts, above) + F.pmod(x, F.get(sizes, above)))))
        # A list of one list: tests on labels stay above it, else each would have all levels' expressions within it.
        names = [f"__l{k + 1}" for k in range(len(self.may))]
        return rel.withColumn("labels", F.explode(F.array(F.array(*names)))).drop(*names)

    def fits(self, q: Node, label: Column) -> Column:
        return label.isNotNull() if q.label == "*" else label == self.code.get(q.label, -1)

    def above(self, rel: DataFrame, q: Node, c: Node) -> DataFrame:
        """``rel`` with the places of ``q`` above those of ``c``."""
        below, at = F.col(f"at_{c.name}"), f"at_{q.name}"
        if c.axis == CHILD:
            return rel.withColumn(at, below - 1).where((F.col(at) >= 1) & self.fits(q, F.get("labels", F.col(at) - 1)))
        places = [(k + 1, (F.lit(k + 1) < below) & self.fits(q, F.get("labels", F.lit(k)))) for k, here in enumerate(self.may) if q.label == "*" or q.label in here]
        if len(places) == 1:
            return rel.where(places[0][1]).withColumn(at, F.lit(places[0][0]))
        each = F.array(*(F.when(test, F.lit(k)) for k, test in places)) if places else F.array().cast("array<int>")
        return rel.withColumn(at, F.explode(each)).where(F.col(at).isNotNull())


def store_labels(nodes: DataFrame, only: set[str] | None = None) -> tuple[dict[str, list[str]], DataFrame]:
    """The alphabets and a table of extended labels, made once beside the nodes; of the labels ``only``, if given."""
    alphabet = alphabets(nodes)
    labelled = extended_labels(nodes, alphabet)
    return alphabet, materialize(labelled if only is None else labelled.where(F.col("label").isin(sorted(only))), "ext-labels")


def leaf_label_join(nodes: DataFrame, p: Pattern, stored: tuple[dict[str, list[str]], DataFrame] | None = None) -> DataFrame:
    """Reads only elements of leaf query nodes; their extended labels tell the labels above, and prefixes are the ancestors' identities, numbered by
    what is stored with the label. ``stored`` is what ``store_labels`` gives; without it labels are made here. Where no label may stand below itself,
    labels are decoded level by level, and a node is looked for on the levels that the alphabets allow it on."""
    if any(q.where is not None and q.children for q in p.nodes):
        raise ValueError("predicates on inner query nodes need their elements; use another method")
    alphabet, labelled = stored or store_labels(nodes)
    may = levels(alphabet)
    steps = Steps(alphabet, may) if may else None
    relations = []
    for path in p.paths():
        leaf = path[-1]
        rel = labelled if leaf.label == "*" else labelled.where(F.col("label") == leaf.label)
        rel = rel.select("doc_id", "ids", "ext_label", F.size("ext_label").alias(f"at_{leaf.name}"))
        rel = steps.decoded(rel) if steps else rel.withColumn("labels", decode(F.col("ext_label"), alphabet))
        for c, q in zip(reversed(path), reversed(path[:-1]), strict=False):
            if steps:
                rel = steps.above(rel, q, c)
                continue
            below = F.col(f"at_{c.name}")
            if c.axis == CHILD:
                rel = rel.withColumn(f"at_{q.name}", below - 1).where(F.col(f"at_{q.name}") >= 1).where(_label_at(q, F.col(f"at_{q.name}")))
            else:
                places = F.when(below > 1, F.filter(F.sequence(F.lit(1), below - 1), partial(_label_at, q)))
                rel = rel.withColumn(f"at_{q.name}", F.explode(places))
        if p.anchored:
            rel = rel.where(F.col(f"at_{path[0].name}") == 1)
        relations.append((path, rel.select("doc_id", *(F.get("ids", F.col(f"at_{n.name}") - 1).alias(n.name) for n in path))))
    return _project(_merge_paths(relations), p)


# -- whole-tree navigation and the single-return stream matcher ---------------------------------------------------------


def navigate_document(rows: list[tuple], p: Pattern) -> list[tuple]:
    """Brute force over one document held in memory; rows (node_id, label, left, right, level)."""
    by_id = rows

    def fits(q: Node, r: tuple) -> bool:
        return (q.label in ("*", r[1])) and not (q is p.root and p.anchored and r[4] != 1)

    def partners(q: Node, c: Node, r: tuple) -> list[tuple]:
        return [m for m in by_id if r[2] < m[2] < r[3] and (c.axis != CHILD or m[4] == r[4] + 1) and fits(c, m) and holds(c, m)]

    memo: dict[tuple, bool] = {}

    def holds(q: Node, r: tuple) -> bool:
        key = (q.name, r[0])
        if key not in memo:
            found = {c.name: c.optional or bool(partners(q, c, r)) for c in q.children}

            def value(f) -> bool:
                return found[f] if isinstance(f, str) else (any if f[0] == "or" else all)(map(value, f[1]))

            memo[key] = value(q.formula) if q.formula else all(found.values())
        return memo[key]

    def listings(q: Node, r: tuple) -> list[dict]:
        out = [{q.name: r[0]} if q.role == RETURN else {}]
        for c in q.children:
            if not c.returns:
                continue
            some = partners(q, c, r)
            group, chain = c, some
            while group.role == NONE and sum(x.returns for x in group.children) == 1:
                below = next(x for x in group.children if x.returns)
                chain = list({m[0]: m for e in chain for m in partners(group, below, e)}.values())
                group = below
            if group.role == GROUP:
                part = [{group.name: ",".join(map(str, sorted(m[0] for m in chain)))}]
            else:
                part = [t for m in some for t in listings(c, m)] or [{n.name: "" if n.role == GROUP else None for n in c.walk() if n.role != NONE}]
            out = [a | b for a in out for b in part]
        return out

    names = [n.name for n in p.returned]
    found = {tuple(t[n] for n in names) for r in by_id if fits(p.root, r) and holds(p.root, r) for t in listings(p.root, r)}
    return sorted(found, key=lambda t: tuple((x is not None, x if isinstance(x, int) else 0) for x in t))


def navigate(nodes: DataFrame, p: Pattern) -> DataFrame:
    shown = [(n.name, n.role) for n in p.returned]

    def run(table: pa.Table) -> pa.Table:
        rows = list(zip(*(table.column(c).to_pylist() for c in ("node_id", "label", "left_pos", "right_pos", "level")), strict=True))
        found = navigate_document(sorted(rows, key=lambda r: r[2]), p)
        out = {"doc_id": pa.array([table.column("doc_id")[0].as_py()] * len(found), pa.int64())}
        return pa.table(out | {n: pa.array([t[k] for t in found], pa.string() if role == GROUP else pa.int64()) for k, (n, role) in enumerate(shown)})

    schema = ", ".join(["doc_id long", *(f"`{n}` {'string' if role == GROUP else 'long'}" for n, role in shown)])
    return scan(nodes, p).select("doc_id", "node_id", "label", "left_pos", "right_pos", "level").groupBy("doc_id").applyInArrow(run, schema)


class SingleReturnStream:
    """Tags in, ids of the one returning node out. Every open element holds, per query node, whether each branch is met and the candidate
    ids found below; candidates move up when an element closes. ``moved`` counts candidates moved, the factor that nested stacks avoid."""

    def __init__(self, p: Pattern):
        if len(p.returned) != 1 or p.returned[0].role != RETURN or any(q.optional or q.formula for q in p.nodes):
            raise ValueError("one returning node and mandatory branches are expected")
        self.p, self.order = p, p.nodes
        self.target = p.returned[0].name
        self.path: list[tuple[int, str, dict]] = []
        self.found: set[int] = set()
        self.moved = 0
        self._next = 0

    def open(self, label: str) -> None:
        self._next += 1
        self.path.append((self._next, label, {}))

    def close(self) -> None:
        node, label, held = self.path.pop()
        up = self.path[-1][2] if self.path else None
        for q in self.order:
            fits = q.label in ("*", label) and not (q is self.p.root and self.p.anchored and self.path)
            if fits and all((c.name, c.axis) in held for c in q.children):
                own = {node} if q.name == self.target else set()
                own = own.union(*(held[c.name, c.axis] for c in q.children)) if q.children else own
                self.moved += len(own)
                if q is self.p.root:
                    self.found |= own
                elif up is not None:
                    up.setdefault((q.name, q.axis), set()).update(own)
            if up is not None and q.axis != CHILD and (q.name, q.axis) in held:
                self.moved += len(held[q.name, q.axis])
                up.setdefault((q.name, q.axis), set()).update(held[q.name, q.axis])


def stream_single_return(tags: DataFrame, p: Pattern, moved: bool = False) -> DataFrame:
    """Batch form over (doc_id, seq, kind, label): one pass per document in tag order. With ``moved``: per document, the tags read and the
    candidates moved, instead of the answers."""
    name = p.returned[0].name

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, m, read = object(), None, 0

        def done():
            if moved:
                return pa.RecordBatch.from_arrays([pa.array([now], pa.int64()), pa.array([read], pa.int64()), pa.array([m.moved], pa.int64()), pa.array([len(m.found)], pa.int64())], ["doc_id", "tags", "moved", "found"])
            return pa.RecordBatch.from_arrays([pa.array([now] * len(m.found), pa.int64()), pa.array(sorted(m.found), pa.int64())], ["doc_id", name])

        for batch in batches:
            for doc_id, kind, label in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
                if doc_id != now:
                    if m:
                        yield done()
                    now, m, read = doc_id, SingleReturnStream(p), 0
                read += 1
                m.open(label) if kind == "open" else m.close()
        if m:
            yield done()

    ordered = tags.repartition("doc_id").sortWithinPartitions("doc_id", "seq").select("doc_id", "kind", "label")
    return ordered.mapInArrow(run, "doc_id long, tags long, moved long, found long" if moved else f"doc_id long, `{name}` long")


__all__ = [
    "alphabets", "decode", "edge_joins", "extended_labels", "holistic_two_phase", "leaf_label_join", "navigate", "navigate_document", "outer_join_optional", "path_join", "path_stack",
    "post_process", "store_labels", "stream_single_return", "two_phase_paths", "SingleReturnStream",
]
