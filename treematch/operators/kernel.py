"""One-pass matching of a document with nested stacks: the imperative engine, for counters, streams and early emission.

Nodes arrive in pre-order and are handled when they close, which is post-order. Each query node has a store: a list of
trees of stacks. A stack holds members that contain one another, the outermost on top; a tree's child stacks hold members below all
of its root stack. A closing element finds its descendants in a store as the trailing trees, those that end after the element starts;
they satisfy a branch (for a child edge: only a tree's top one level down), become one tree, and the links kept for the element are pairs of
a stack and its height at that time, so what is pushed on it later is no part of the link.

Query nodes of one element are handled in the pattern's pre-order, so an element never finds itself. A store of an existence-only node keeps
one stack with at most one element per tree.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, field
from itertools import product

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treematch.plans.pattern import CHILD, DESCENDANT, GROUP, NONE, Node, Pattern


@dataclass(slots=True)
class Element:
    node_id: int
    label: str
    left: int
    level: int
    right: int = 0
    tests: dict | None = None  # query node -> outcome of its predicate, where it has one


@dataclass
class Counters:
    scanned: int = 0
    pushed: int = 0
    absorbed: int = 0
    stacks: int = 0
    edges: int = 0
    peak: int = 0
    live: int = 0
    emitted: int = 0


@dataclass(slots=True, eq=False)
class Stack:
    start: int
    end: int
    elements: list = field(default_factory=list)
    below: list = field(default_factory=list)


Link = tuple[Stack, int]


class NestedStackStore:
    def __init__(self, counters: Counters, existence_only: bool = False):
        self.trees: list[Stack] = []
        self.counters, self.existence_only = counters, existence_only

    def _trailing(self, e: Element) -> list[Stack]:
        k = len(self.trees)
        while k and self.trees[k - 1].end > e.left:
            k -= 1
        under = self.trees[k:]
        del self.trees[k:]
        self.counters.absorbed += len(under)
        return under

    def _united(self, under: list[Stack]) -> Stack:
        if len(under) == 1:
            return under[0]
        self.counters.stacks += 1
        root = Stack(under[0].start, under[-1].end)
        if self.existence_only:
            self.counters.live -= sum(len(t.elements) for t in under)
        else:
            root.below = under
        return root

    def absorb(self, e: Element, axis: str) -> list[Link]:
        """Links from ``e`` to its partners here; empty if there is none. Trees under ``e`` become one."""
        under = self._trailing(e)
        if not under:
            return []
        links = [(t, len(t.elements)) for t in under if axis == DESCENDANT or (t.elements and t.elements[-1].level == e.level + 1)]
        self.trees.append(self._united(under))
        if not self.existence_only:
            self.counters.edges += len(links)
        return links

    def push(self, e: Element) -> None:
        under = self._trailing(e)
        if under:
            root = self._united(under)
            if self.existence_only:
                self.counters.live -= len(root.elements)
                root.elements.clear()
        else:
            self.counters.stacks += 1
            root = Stack(e.left, e.right)
        root.start, root.end = min(root.start, e.left), max(root.end, e.right)
        root.elements.append(e)
        self.trees.append(root)
        self.counters.pushed += 1
        self.counters.live += 1
        self.counters.peak = max(self.counters.peak, self.counters.live)

    def clear(self) -> None:
        self.trees.clear()


def expand(link: Link, axis: str) -> Iterator[Element]:
    """The members of a link in document order."""
    stack, height = link
    if axis == CHILD:
        yield stack.elements[height - 1]
        return
    yield from reversed(stack.elements[:height])
    todo = list(reversed(stack.below))
    while todo:
        s = todo.pop()
        yield from reversed(s.elements)
        todo.extend(reversed(s.below))


def merged_children(lists: list[tuple[Element, list[Element]]]) -> list[Element]:
    """The children of several elements in document order, in one pass and without a sort. Elements come in document order and each list is in
    order; an element inside another one interrupts the outer one's list, which goes on after it."""
    out: list[Element] = []
    waiting: list[tuple[Element, Iterator[Element], Element | None]] = []  # element, rest of its list, next of it

    def give(before: int | None) -> None:
        e, rest, head = waiting.pop()
        while head is not None and (before is None or head.left <= before):
            out.append(head)
            head = next(rest, None)
        if before is not None:
            waiting.append((e, rest, head))

    for e, children in lists:
        while waiting and waiting[-1][0].right < e.left:
            give(None)
        if waiting:
            give(e.left)
        rest = iter(children)
        waiting.append((e, rest, next(rest, None)))
    while waiting:
        give(None)
    return out


class Matcher:
    """Feed ``open`` and ``close`` in document order; ``finish`` ends the document. Tuples (node ids by returning query node; lists for
    groups) go to ``emit``: at the end, or with ``early`` whenever the outermost open element of the top branch node closes."""

    def __init__(self, p: Pattern, emit: Callable[[tuple], None], early: bool = False, prefix: bool = False, collapse: bool = True):
        from treematch.operators.enumerate import _with_hidden

        if any(q.axis not in (CHILD, DESCENDANT) for q in p.nodes):
            raise ValueError("this engine has child and descendant steps only")
        self.shown = [n.name for n in p.returned]
        self.p, self.hidden = _with_hidden(p)
        self.emit, self.early, self.prefix = emit, early, prefix or early
        self.counters = Counters()
        self.order = self.p.nodes
        self.by_label: dict[str, list[Node]] = {}
        for q in self.order:
            self.by_label.setdefault(q.label, []).append(q)
        self.rank = {q.name: k for k, q in enumerate(self.order)}
        self.parent = {c.name: q for q in self.order for c in q.children}
        top = self.p.top_branch().name
        self.stores = {
            q.name: NestedStackStore(self.counters, collapse and q.existence_only and q is not self.p.root and not (early and q.name == top)) for q in self.order
        }
        self.top = self.p.top_branch()
        self.spine: list[Node] = []
        n = self.parent.get(self.top.name)
        while n:
            self.spine.insert(0, n)
            n = self.parent.get(n.name)
        self.reset()

    def reset(self) -> None:
        self.path: list[Element] = []
        self.open_: dict[str, list[Element]] = {q.name: [] for q in self.order}
        self._clear()
        self.seen: set[tuple] = set()
        self.seen_by: dict[int, set[tuple]] = {}

    def _clear(self) -> None:
        for s in self.stores.values():
            s.clear()
        self.links: dict[tuple[str, int, str], list[Link]] = {}
        self.above: dict[int, list[tuple]] = {}
        self.counters.live = 0

    def _queries(self, label: str) -> list[Node]:
        found = self.by_label.get(label, []) + self.by_label.get("*", [])
        return sorted(found, key=lambda q: self.rank[q.name]) if len(found) > 1 else found

    def _tests(self, q: Node, e: Element) -> bool:
        return not (q is self.p.root and self.p.anchored and e.level != 1) and (e.tests is None or e.tests.get(q.name, True))

    def _has_prefix(self, q: Node, e: Element) -> bool:
        up = self.parent.get(q.name)
        if up is None:
            return True
        held = self.open_[up.name]
        k = len(held) - 1
        if k >= 0 and held[k] is e:  # the element itself may stand for the node above
            k -= 1
        return k >= 0 and (q.axis == DESCENDANT or held[k].level == e.level - 1)

    def open(self, e: Element) -> None:
        self.counters.scanned += 1
        self.path.append(e)
        if self.prefix:
            for q in self._queries(e.label):
                if self._tests(q, e) and self._has_prefix(q, e):
                    self.open_[q.name].append(e)

    def close(self, right: int) -> None:
        e = self.path.pop()
        e.right = right
        for q in self._queries(e.label):
            if self.prefix and not (self.open_[q.name] and self.open_[q.name][-1] is e):
                continue
            if self._tests(q, e) and self._satisfied(q, e):
                self.stores[q.name].push(e)
                if self.early and q is self.top:
                    self.above[e.node_id] = self._above(e)
        if self.prefix:
            for q in self._queries(e.label):
                if self.open_[q.name] and self.open_[q.name][-1] is e:
                    self.open_[q.name].pop()
                    if self.early and q is self.top and not self.open_[q.name]:
                        self._emit_fragment()
        self.seen_by.pop(e.node_id, None)

    def _satisfied(self, q: Node, e: Element) -> bool:
        held: dict[str, bool] = {}
        for c in q.children:
            links = self.stores[c.name].absorb(e, c.axis)
            held[c.name] = bool(links) or c.optional
            if links and c.returns:
                self.links[q.name, e.node_id, c.name] = links
            if not q.formula and not held[c.name]:
                return False

        def value(f) -> bool:
            return held[f] if isinstance(f, str) else (any if f[0] == "or" else all)(map(value, f[1]))

        return value(q.formula) if q.formula else True

    def _reach(self, q: Node, elements: list[Element], c: Node, single: bool) -> list[Element]:
        """All that a set leads to, in document order: for descendants only its outermost elements are asked, children are merged."""
        if c.axis == CHILD and not single:
            return merged_children([(e, [m for link in self.links.get((q.name, e.node_id, c.name), ()) for m in expand(link, CHILD)]) for e in elements])
        if c.axis == DESCENDANT and not single:
            tops, end = [], -1
            for e in elements:
                if e.left > end:
                    tops.append(e)
                    end = e.right
            elements = tops
        return [m for e in elements for link in self.links.get((q.name, e.node_id, c.name), ()) for m in expand(link, c.axis)]

    def _walk(self, q: Node, elements: list[Element], single: bool) -> Iterator[tuple[Node, list[Element]]]:
        for c in q.children:
            if not c.returns:
                continue
            here, n = self._reach(q, elements, c, single), c
            while n.role == NONE:
                nxt = next(x for x in n.children if x.returns)
                here, n = self._reach(n, here, nxt, False), nxt
            yield n, here

    def _tuples(self, q: Node, e: Element) -> Iterator[dict]:
        parts: list[list[dict]] = []
        for n, reached in self._walk(q, [e], True):
            if n.role == GROUP:
                parts.append([{n.name: [m.node_id for m in reached]}])
            else:
                some = [t for m in reached for t in self._tuples(n, m)]
                parts.append(some or [{x.name: [] if x.role == GROUP else None for x in n.walk() if x.role != NONE}])
        own = {q.name: e.node_id} if q.role != NONE else {}
        for combo in product(*parts):
            out = dict(own)
            for d in combo:
                out |= d
            yield out

    def _answers(self, q: Node, elements: list[Element]) -> Iterator[dict]:
        """Tuples from all members of ``q``."""
        if q.role == GROUP:
            yield {q.name: [e.node_id for e in elements]}
        elif q.role != NONE:
            for e in elements:
                yield from self._tuples(q, e)
        elif q.returns:
            for n, reached in self._walk(q, elements, False):
                if n.role == GROUP:
                    yield {n.name: [m.node_id for m in reached]}
                else:
                    for m in reached:
                        yield from self._tuples(n, m)
        elif elements:
            yield {}

    def _members(self, q: Node) -> list[Element]:
        return [m for t in self.stores[q.name].trees for m in expand((t, len(t.elements)), DESCENDANT)]

    def _put(self, t: dict) -> None:
        row = tuple(tuple(t[n]) if isinstance(t.get(n), list) else t.get(n) for n in self.shown)
        if self.early and not self.top.returns:
            # Elements above alone: a row can come again only while its last one is open.
            ids = [x for x in row if x is not None]
            known = self.seen_by.setdefault(max(ids), set()) if ids else self.seen
            if row in known:
                return
            known.add(row)
        elif self.hidden:
            if row in self.seen:
                return
            self.seen.add(row)
        self.counters.emitted += 1
        self.emit(row)

    def _above(self, e: Element) -> list[tuple]:
        """Bindings of the query nodes above the top branch for one of its elements, as ids of the returning ones."""
        partial: list[tuple[Element, tuple]] = [(e, ())]
        below = self.top
        for q in reversed(self.spine):
            grown = []
            for low, ids in partial:
                for high in self.open_[q.name]:
                    if high.left < low.left and (below.axis == DESCENDANT or high.level == low.level - 1):
                        grown.append((high, ((high.node_id, *ids) if q.role != NONE else ids)))
            partial, below = grown, q
        return list(dict.fromkeys(ids for _, ids in sorted(partial, key=lambda x: x[1])))

    def _emit_fragment(self) -> None:
        names = [q.name for q in self.spine if q.role != NONE]
        members = self._members(self.top)
        if names or any(q.role == NONE for q in self.spine):
            if names:
                for m in members:
                    below = list(self._tuples(self.top, m)) if self.top.returns else [{}]
                    for ids in self.above.get(m.node_id, []):
                        for t in below:
                            self._put(dict(zip(names, ids, strict=True)) | t)
            else:
                for t in self._answers(self.top, members):
                    self._put(t)
        else:
            for t in self._answers(self.top, members):
                self._put(t)
        self._clear()

    def finish(self, right: int | None = None) -> None:
        while self.path:
            right = (right or self.path[-1].left) + 1
            self.close(right)
        if not self.early:
            for t in self._answers(self.p.root, self._members(self.p.root)):
                self._put(t)
        self.reset()


def match_document(nodes: list[tuple], p: Pattern, **options) -> tuple[list[tuple], Matcher]:
    """``nodes``: (node_id, label, left, right, level) in pre-order. The answer in emission order, and the matcher with its counters."""
    out: list[tuple] = []
    m = Matcher(p, out.append, **options)
    feed(m, nodes)
    return out, m


def feed(m: Matcher, nodes: list[tuple]) -> None:
    rights: list[int] = []
    for node_id, label, left, right, level, *tests in nodes:
        while rights and rights[-1] < left:
            m.close(rights.pop())
        m.open(Element(node_id, label, left, level, tests=tests[0] if tests else None))
        rights.append(right)
    while rights:
        m.close(rights.pop())
    m.finish()


def _by_document(batches: Iterator[pa.RecordBatch], width: int) -> Iterator[tuple[object, list[tuple]]]:
    """Documents of a task's sorted rows; one may span several batches."""
    now, rows, begun = None, [], False
    for batch in batches:
        columns = [c.to_pylist() for c in batch.columns]
        for doc_id, *row in zip(*columns[:width], strict=True):
            if begun and doc_id != now:
                yield now, rows
                rows = []
            now, begun = doc_id, True
            rows.append(tuple(row))
    if begun:
        yield now, rows


def _arranged(nodes: DataFrame, p: Pattern) -> DataFrame:
    from treematch.operators.members import scan

    tested = [q for q in p.nodes if q.where is not None]
    df = scan(nodes, p)
    tests = F.create_map(*(x for q in tested for x in (F.lit(q.name), F.coalesce(q.where(), F.lit(False))))) if tested else None
    columns = [F.col(c) for c in ("doc_id", "node_id", "label", "left_pos", "right_pos", "level")] + ([tests.alias("tests")] if tested else [])
    return df.select(*columns).repartition("doc_id").sortWithinPartitions("doc_id", "left_pos")


def answer_batches(answers: Iterator[tuple[object, list[tuple]]], shown: list[tuple[str, str]], size: int = 10_000) -> Iterator[pa.RecordBatch]:
    """(document, its tuples) as batches that hold the answers of many small documents."""

    def batch(ids: list, part: list[tuple]) -> pa.RecordBatch:
        columns = [pa.array(ids, pa.int64())]
        for k, (_, role) in enumerate(shown):
            column = [t[k] for t in part]
            columns.append(pa.array([",".join(map(str, x)) for x in column], pa.string()) if role == GROUP else pa.array(column, pa.int64()))
        return pa.RecordBatch.from_arrays(columns, ["doc_id", *(n for n, _ in shown)])

    ids, waiting = [], []
    for doc_id, found in answers:
        for a in range(0, len(found), size):
            part = found[a : a + size]
            ids += [doc_id] * len(part)
            waiting += part
            if len(waiting) >= size:
                yield batch(ids, waiting)
                ids, waiting = [], []
    if waiting:
        yield batch(ids, waiting)


SHAPE_NODES, SHAPES, SHAPE_ANSWERS = 64, 20_000, 1000


def whole_documents(batches: Iterator[pa.RecordBatch], by: int) -> Iterator[pa.Table]:
    """Sorted rows in tables that end where a document does; the first ``by`` columns tell documents apart."""
    waiting: list[pa.RecordBatch] = []
    last = None
    for batch in batches:
        if not batch.num_rows:
            continue
        keys = _keys(batch.columns[:by])
        starts = np.flatnonzero((keys[:, 1:] != keys[:, :-1]).any(axis=0)) + 1
        if last is not None and (keys[:, 0] != last).any():
            starts = np.insert(starts, 0, 0)
        last = keys[:, -1]
        if len(starts):
            cut = int(starts[-1])
            if waiting or cut:
                yield pa.Table.from_batches([*waiting, batch.slice(0, cut)]).combine_chunks()
            waiting = [batch.slice(cut)]
        else:
            waiting.append(batch)
    if waiting:
        yield pa.Table.from_batches(waiting).combine_chunks()


def _keys(columns: list) -> np.ndarray:
    """A line per column; a null is a document of its own."""
    return np.stack([np.concatenate([c.is_null().to_numpy(zero_copy_only=False)[None, :], c.fill_null(0).to_numpy(zero_copy_only=False)[None, :]]) for c in columns]).reshape(2 * len(columns), -1)


def answer_shapes(batches: Iterator[pa.RecordBatch], m: Matcher, found: list[tuple], shown: list[tuple[str, str]], by: int = 1, placed=None, size: int = 100_000) -> Iterator[pa.RecordBatch]:
    """Answers of sorted documents, document by document or shape by shape. After ``by`` key columns come node_id, label and level, and left_pos and
    right_pos unless ``placed`` makes positions of the levels. Documents whose nodes have the same labels and places differ in their ids
    only, so the matcher ``m`` (which gives its answers to ``found``) takes small ones once a shape: up to ``SHAPE_NODES`` nodes, ``SHAPES`` shapes and
    ``SHAPE_ANSWERS`` answers are remembered in a task; any other document is matched by itself."""
    known: dict[bytes, list] = {}
    codes: dict[str, int] = {}

    def matched(labels: list, numbers: np.ndarray) -> list:
        """A column per shown node: places of its ids in the document (-1 for none), or lists of places for groups."""
        level, *at = (c.tolist() for c in numbers)
        if placed:
            rows = placed([(k, label, n, None) for k, (label, n) in enumerate(zip(labels, level, strict=True))])
        else:
            rows = list(zip(range(len(labels)), labels, *at, level, strict=True))
        feed(m, rows)
        out = [[t[k] for t in found] if role == GROUP else np.array([-1 if t[k] is None else t[k] for t in found], np.int64) for k, (_, role) in enumerate(shown)]
        out.append(len(found))
        found.clear()
        return out

    for table in whole_documents(batches, by):
        doc, node = table.column(0).chunk(0), table.column(by).to_numpy()
        texts = table.column(by + 1).chunk(0).dictionary_encode()
        names = texts.dictionary.to_pylist()
        label = np.array([codes.setdefault(x, len(codes)) for x in names], np.int64)[texts.indices.to_numpy()]
        keys = _keys([c.chunk(0) for c in table.columns[:by]])
        edges = np.concatenate([[0], np.flatnonzero((keys[:, 1:] != keys[:, :-1]).any(axis=0)) + 1, [len(node)]])
        numbers = np.stack([table.column(k).to_numpy().astype(np.int64) for k in range(by + 2, table.num_columns)])
        numbers[1:] -= np.repeat(numbers[1:2, edges[:-1]], np.diff(edges), axis=1) if len(numbers) > 1 else 0
        shape = np.ascontiguousarray(np.concatenate([label[None, :], numbers]).T.astype(np.int32))
        same: dict[bytes, list[int]] = {}
        alone: list[tuple[int, int]] = []
        for a, b in zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True):
            if b - a <= SHAPE_NODES:
                same.setdefault(shape[a:b].tobytes(), []).append(a)
            else:
                alone.append((a, b))
        parts: list[tuple[np.ndarray, list]] = []
        width, text_of = shape.shape[1], list(codes)
        for key, starts in same.items():
            answers = known.get(key)
            if answers is None:
                a, b = starts[0], starts[0] + len(key) // (4 * width)
                answers = matched([text_of[k] for k in label[a:b].tolist()], numbers[:, a:b])
                if answers[-1] <= SHAPE_ANSWERS:
                    if len(known) >= SHAPES:
                        known.clear()
                    known[key] = answers
            if answers[-1]:
                parts.append((np.array(starts, np.int64), answers))
        for a, b in alone:
            answers = matched([text_of[k] for k in label[a:b].tolist()], numbers[:, a:b])
            if answers[-1]:
                parts.append((np.array([a], np.int64), answers))
        if not parts:
            continue
        columns = [doc.take(pa.array(np.concatenate([np.repeat(starts, answers[-1]) for starts, answers in parts])))]
        for k, (_, role) in enumerate(shown):
            if role == GROUP:
                columns.append(pa.array([",".join(str(node[a + i]) for i in some) for starts, answers in parts for a in starts.tolist() for some in answers[k]], pa.string()))
            else:
                places = np.concatenate([np.where(answers[k] < 0, -1, starts[:, None] + answers[k]).ravel() for starts, answers in parts])
                columns.append(pa.array(node[np.maximum(places, 0)], pa.int64(), mask=places < 0))
        out = pa.RecordBatch.from_arrays(columns, ["doc_id", *(n for n, _ in shown)])
        for a in range(0, out.num_rows, size):
            yield out.slice(a, size)


def kernel_match(nodes: DataFrame, p: Pattern, early: bool = False, prefix: bool = False, collapse: bool = True) -> DataFrame:
    """The answers as ``enumerate_pattern`` gives them, by this engine. A task holds one document's stores at a time."""

    bare = p.with_nodes(**{q.name: {"where": None} for q in p.nodes})  # predicates travel as columns
    shown = [(n.name, n.role) for n in p.returned]
    width = 7 if any(q.where is not None for q in p.nodes) else 6

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: list[tuple] = []
        m = Matcher(bare, found.append, early=early, prefix=prefix, collapse=collapse)

        def answers():
            for doc_id, rows in _by_document(batches, width):
                feed(m, [(*r[:5], dict(r[5])) for r in rows])
                yield doc_id, found
                found.clear()

        return answer_batches(answers(), shown) if width == 7 else answer_shapes(batches, m, found, shown)

    schema = ", ".join(["doc_id long", *(f"`{n}` {'string' if role == GROUP else 'long'}" for n, role in shown)])
    arranged = _arranged(nodes, p)
    return (arranged if width == 7 else arranged.select("doc_id", "node_id", "label", "level", "left_pos", "right_pos")).mapInArrow(run, schema)


_COUNTERS = ("scanned", "pushed", "absorbed", "stacks", "edges", "peak", "emitted")


def kernel_counters(nodes: DataFrame, p: Pattern, early: bool = False, prefix: bool = False, collapse: bool = True) -> DataFrame:
    """One row per document with the operation counters of a run."""
    bare = p.with_nodes(**{q.name: {"where": None} for q in p.nodes})
    width = 7 if any(q.where is not None for q in p.nodes) else 6

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for doc_id, rows in _by_document(batches, width):
            fixed = [(*r[:5], dict(r[5])) for r in rows] if width == 7 else rows
            _, m = match_document(fixed, bare, early=early, prefix=prefix, collapse=collapse)
            yield pa.RecordBatch.from_arrays([pa.array([doc_id], pa.int64()), *(pa.array([getattr(m.counters, c)], pa.int64()) for c in _COUNTERS)], ["doc_id", *_COUNTERS])

    return _arranged(nodes, p).mapInArrow(run, ", ".join(["doc_id long", *(f"{c} long" for c in _COUNTERS)]))


def stack_encoding(nodes: DataFrame, label: str) -> DataFrame:
    """Where each element of a label stands in a nested-stack store that has taken the whole document: the outermost element of its stack and
    the stack's height."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for doc_id, rows in _by_document(batches, 6):
            store = NestedStackStore(Counters())
            for node_id, name, left, right, level in sorted(rows, key=lambda r: r[3]):  # as they close
                store.push(Element(node_id, name, left, level, right))
            out, todo = [], list(store.trees)
            while todo:
                s = todo.pop()
                out += [(doc_id, e.node_id, s.elements[-1].node_id, len(s.elements)) for e in s.elements]
                todo += s.below
            yield pa.RecordBatch.from_arrays([pa.array(list(c), pa.int64()) for c in zip(*out, strict=True)], ["doc_id", "node_id", "outermost", "height"])

    one = nodes.where(F.col("label") == label).select("doc_id", "node_id", "label", "left_pos", "right_pos", "level")
    return one.repartition("doc_id").sortWithinPartitions("doc_id", "left_pos").mapInArrow(run, "doc_id long, node_id long, outermost long, height long")
