"""Secret scan: known shapes, and random strings that a public vocabulary can't shorten.

Base kinds are assignments to password-like names, access key ids and long lower-case hex runs. The method adds
``random``: unbroken runs of key characters whose characters per token are below ``RATIO`` (written language and
names made of words have more). Where words beside a key lift a run's ratio, the parts between its separators, and stretches
of neighbouring parts that are each below the ratio, are tested alone. Known digests (hex of a digest's length), UUIDs, dates and
numbers, and runs of lower-case or of upper-case letters alone are no secrets of that kind; nor is what a base span already covers.

Spans are kind:start:end in code points, end exclusive, by start and then kind. Defined results: null and empty
texts have no span; rows that repeat an id are separate rows; an empty table gives no rows."""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_left
from collections.abc import Iterator
from itertools import accumulate

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treematch.llm.common import Memo, slices

RATIO = 2.0
LEAST = 20
KINDS = ("assign", "access", "hex", "random")

# The base patterns.
_ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
_ACCESS = re.compile(r"AKIA[A-Z0-9]+")
_HEX = re.compile(r"[0-9a-f]{24,}")
_RUN = re.compile(r"[A-Za-z0-9+/_-]{%d,}={0,2}" % LEAST)
_PART = re.compile(r"[A-Za-z0-9]+={0,2}")
_KNOWN = (
    re.compile(r"(?:[0-9a-f]{32}|[0-9a-f]{40}|[0-9a-f]{56}|[0-9a-f]{64}|[0-9a-f]{96}|[0-9a-f]{128})", re.IGNORECASE),  # digests
    re.compile(r"[0-9a-f]{8}(?:-[0-9a-f]{4}){3}-[0-9a-f]{12}", re.IGNORECASE),  # UUIDs
    re.compile(r"[0-9_/+-]*"),  # numbers and dates
    re.compile(r"[0-9]{4}-[0-9]{2}-[0-9]{2}T[0-9]{4,}Z?"),
    re.compile(r"[A-Z]?[a-z]+(?:[_/+-][A-Z]?[a-z]+)*|[A-Z]+(?:[_/+-][A-Z]+)*"),  # plain words
)


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, rank of the kind, end), in order."""
    out = [(m.start(), 0, m.end()) for m in _ASSIGN.finditer(text) if len(m[2]) >= 6]
    out += [(m.start(), 1, m.end()) for m in _ACCESS.finditer(text) if m.end() - m.start() >= 20]
    out += [(m.start(), 2, m.end()) for m in _HEX.finditer(text)]
    return sorted(out)


def _is_known(run: str) -> bool:
    return any(p.fullmatch(run) for p in _KNOWN)


def scanner(vocabulary: str, ratio: float = RATIO):
    """A function from a text to its base spans and those of the method."""
    import base64

    from treematch import _tokenizer_assets
    import tiktoken

    with open(vocabulary, "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    encoding = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})

    def below(run: str) -> bool:
        return len(run) < ratio * len(encoding.encode_ordinary(run))

    def stretches(run: str) -> list[tuple[int, int]]:
        """(start, end) of what is random in a run: the whole, else stretches of its parts."""
        if _is_known(run):
            return []
        if below(run):
            return [(0, len(run))]
        out: list[tuple[int, int]] = []
        start = end = -1  # of the stretch that goes on
        parts = [m.span() for m in _PART.finditer(run)]
        for a, b in [*parts, (len(run) + 2, 0)]:
            low = b > 0 and below(run[a:b])
            if low and start >= 0:
                end = b
                continue
            if start >= 0 and end - start >= LEAST and not _is_known(run[start:end]) and below(run[start:end]):
                out.append((start, end))
            start, end = (a, b) if low else (-1, -1)
        return out

    random = Memo(stretches, 50_000)

    def scan(text: str) -> tuple[list, list]:
        base, added = base_spans(text), []
        ends = list(accumulate((b[2] for b in base), max))  # furthest end so far
        for m in _RUN.finditer(text):
            for a, b in random[m[0]]:
                a, b = a + m.start(), b + m.start()
                k = bisect_left(base, (b,))
                if not k or ends[k - 1] <= a:
                    added.append((a, 3, b))
        return base, added

    return scan


def _joined(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in sorted(spans))


_SCHEMA = "doc_id long, n_assign long, n_access long, n_hex long, n_random long, base_sha256 string, spans string"


def scan(docs: DataFrame, vocabulary: str, ratio: float = RATIO) -> DataFrame:
    """One row per row of ``docs``: doc_id, counts per kind, base_sha256 and spans."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        find = scanner(vocabulary, ratio)
        for batch in slices(batches):
            out: list[list] = [[] for _ in range(7)]
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                base, added = find(text or "")
                kinds = [k for _, k, _ in base]
                row = (doc_id, *map(kinds.count, range(3)), len(added), hashlib.sha256(_joined(base).encode()).hexdigest(), _joined(base + added))
                for column, value in zip(out, row, strict=True):
                    column.append(value)
            types = [pa.int64()] * 5 + [pa.string()] * 2
            yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(out, types, strict=True)], [c.split()[0] for c in _SCHEMA.split(", ")])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, _SCHEMA)
