"""Raw HTML to NODES.

Closing policy (no claim of HTML conformance): comments and declarations are dropped; script and style bodies are opaque
leaves; void and self-closed tags are leaves; a closing tag closes the nearest open element of its name and all opened since; one that matches
nothing is ignored; the end of the text closes the rest. Every open and every close, also an implied one, takes one position.

Null or empty html gives no nodes; a null id keeps its nodes under a null document."""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treematch.model import SCHEMA

_TOKEN = re.compile(r"<!--.*?-->|<!doctype[^>]*>|<script.*?</script>|<style.*?</style>|</?[a-z][^>]*>", re.IGNORECASE | re.DOTALL)
_NAME = re.compile(r"</?([a-z][a-z0-9]*)", re.IGNORECASE)
_ATTRIBUTE = re.compile(r"""([a-zA-Z_:][-\w:.]*)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""")
VOID = frozenset(("br", "meta", "img", "hr", "input", "link"))
OPAQUE = frozenset(("script", "style"))


def tags(html: str | None) -> Iterator[tuple[str, str, dict[str, str]]]:
    """(kind, label, attributes); kind is open, close or leaf."""
    for m in _TOKEN.finditer(html or ""):
        token = m[0]
        if token.startswith("<!"):
            continue
        label = _NAME.match(token)[1].lower()
        if token.startswith("</"):
            yield "close", label, {}
            continue
        head = token[: token.index(">") + 1] if ">" in token else token
        attrs = {a[1].lower(): a[2] or a[3] or a[4] or "" for a in _ATTRIBUTE.finditer(head)}
        yield "leaf" if label in VOID or label in OPAQUE or head.endswith("/>") else "open", label, attrs


def parse(html: str | None) -> list[list]:
    """Nodes in pre-order: [id, parent, label, left, right, level, ancestors, attributes]."""
    nodes: list[list] = []
    open_: list[list] = []
    tick = 0

    def close(n: int) -> None:
        nonlocal tick
        for _ in range(n):
            open_.pop()[4] = tick
            tick += 1

    for kind, label, attrs in tags(html):
        if kind == "close":
            depth = next((k for k in range(len(open_) - 1, -1, -1) if open_[k][2] == label), None)
            if depth is not None:
                close(len(open_) - depth)
            continue
        above = [n[0] for n in open_]
        node = [len(nodes) + 1, above[-1] if above else 0, label, tick, None, len(above) + 1, above, attrs]
        nodes.append(node)
        tick += 1
        open_.append(node)
        if kind == "leaf":
            close(1)
    close(len(open_))
    for n in nodes:  # positions count from 1 at the document's first tag
        n[3] += 1
        n[4] += 1
    return nodes


_TYPES = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.int32(), pa.list_(pa.int64()), pa.string(), pa.map_(pa.string(), pa.string()))
_NAMES = [c.split()[0] for c in SCHEMA.split(", ")]


def _run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        out: list[list] = [[] for _ in _NAMES]
        for doc_id, html in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            for node, parent, label, left, right, level, above, attrs in parse(html):
                for column, value in zip(out, (doc_id, node, parent, label, left, right, level, above, None, list(attrs.items())), strict=True):
                    column.append(value)
        yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(out, _TYPES, strict=True)], _NAMES)


def html_nodes(pages: DataFrame, id_column: str = "page_id", html_column: str = "html") -> DataFrame:
    return pages.select(F.col(id_column).cast("long"), html_column).mapInArrow(_run, SCHEMA)


def tag_stream(pages: DataFrame, id_column: str = "page_id", html_column: str = "html") -> DataFrame:
    """(doc_id, seq, kind, label): the tags of every page in order, leaves as an open and a close, implied closes included."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[list] = [[], [], [], []]
            for doc_id, html in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                events = [e for n in parse(html) for e in ((n[3], "open", n[2]), (n[4], "close", n[2]))]
                for seq, kind, label in sorted(events):
                    for column, value in zip(out, (doc_id, seq, kind, label), strict=True):
                        column.append(value)
            yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(out, (pa.int64(), pa.int64(), pa.string(), pa.string()), strict=True)], ["doc_id", "seq", "kind", "label"])

    return pages.select(F.col(id_column).cast("long"), html_column).mapInArrow(run, "doc_id long, seq long, kind string, label string")
