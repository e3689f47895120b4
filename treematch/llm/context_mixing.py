"""Scoring texts with a context-mixing model: bit predictors over hashed contexts, gated weights, an adaptive last stage.

A text is its words (A-Z lower-cased) in order and an end. Each is coded by binary decisions:

1. Called: do the two words before call for it, that is, is it what followed them most often in the training texts? If not, the same
   for the one word before, where that occurs more than ``LEAST_ASKED`` times in all texts. All contexts are counted, in a distributed table that
   grows with the corpus; no share of the corpus is asked for.
2. Spelled, if it isn't called: its UTF-8 bytes and a space, each byte along its path in a code tree made of the corpus's byte
   counts, so that a byte costs some four decisions. Six predictors give log-odds: hashed contexts of the place and the last one to four
   bytes, whose tables follow the number of distinct words, and the whole prefix, counted exactly.

In both, predictors' log-odds are mixed by weights that a gate selects (how long a context is known and how well, depth of
the decision; or what was called before), the weights follow the coding error in order, and last, adaptive tables refine the mixed
probability. Everything is learned from all training texts. A training text is scored as if what is being coded were missing in the counts
once, so that its score can be set against that of a held-out one; a text that occurs twice finds its copy.

1. One pass over the texts turns a run of documents into a chunk: its dictionary of words and the words' numbers in order.
2. Words meet: a chunk sends each of its words once to a bucket of words that begin alike. Byte counts, code and tables come of all
   buckets; then a bucket trains weights and costs its words, and chunks get counts and costs back in the order in which they sent words.
3. Contexts meet: a chunk sends (context, next word, times) once for each distinct one to the context's part, and gets back in the same order
   what the context calls for. Contexts with over a thousandth of all words are counted by an aggregate and broadcast instead.
4. A document becomes its sums and a histogram of the situations of its calls. The histograms'
   total over training texts trains the weights of calls, and scores follow.

Defined results: null, empty and blank texts are the end alone; rows that repeat an id are separate rows, each learned from; null
ids count as bucket 0 (learned from); without training texts counts are zero and the model is near uniform; an empty table gives no rows."""

from __future__ import annotations

import heapq
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from treematch.llm.common import materialize, passing_tables, slices

CHUNK_WORDS = 3_000_000
END = b""

# Spelling.
PLACES = 12  # bits of the table of places
GROUP_BITS = (16, 17, 18, 19)  # least bits of the tables of one to four bytes back; the last two follow the number of words
MOST_BITS = 22
ORDERS = 6
STRIPE = 1 << 16  # slots that travel together
PRIOR = 0.4
DEPTHS = 8
GATES = (ORDERS + 1) * 4 * DEPTHS
BUCKETS = 33
WORD_BATCH = 1024
BLOCK_WORDS = 30_000
RATE = 0.5
WARM = 8

# Calls.
KEY_CONTEXT, KEY_WORD = 32, 16  # bits; contexts also differ by part, and a part holds a few million lines
PART_BITS = 64 - KEY_CONTEXT - KEY_WORD - 1
KEY_BYTES = (KEY_CONTEXT + KEY_WORD) // 8
_MARK = np.uint64((1 << KEY_WORD) - 1)
CELLS = 31  # a context's circumstances: 0 unknown, else 1 + 5 * size + sureness
RUNS = 4
SITUATIONS = CELLS * CELLS * RUNS * 2
HOT = 2000
LEAST_ASKED = 8
MOST_PARTS = 1 << 20

_M1, _M2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)
_BEGIN = np.uint64(0x5851F42D4C957F2D)


def _spread(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(31))) * _M2
    return h ^ (h >> np.uint64(29))


def _hash_words(words: list[bytes]) -> np.ndarray:
    from xxhash import xxh64_intdigest as digest

    return np.fromiter((digest(w, 1) for w in words), np.uint64, len(words))


def _narrow(counts: np.ndarray) -> bytes:
    """Counts in one byte each where that holds them, else in four."""
    return (counts.astype(np.uint8) if counts.max(initial=0) < 256 else counts.astype(np.uint32)).tobytes()


def _widen(blob: bytes, n: int) -> np.ndarray:
    return np.frombuffer(blob, np.uint8 if len(blob) == n else np.uint32).astype(np.int64)


def _planes(x: np.ndarray, size: int) -> bytes:
    """The ``size`` low bytes of each value, bytes of equal rank together, so that what sorted values share compresses."""
    return np.ascontiguousarray(x.view(np.uint8).reshape(-1, x.itemsize)[:, :size].T).tobytes()


def _unplanes(blob: bytes, kind: type, size: int) -> np.ndarray:
    planes = np.frombuffer(blob, np.uint8).reshape(size, -1)
    out = np.zeros((planes.shape[1], np.dtype(kind).itemsize), np.uint8)
    out[:, :size] = planes.T
    return out.view(kind).ravel()


def _pack(data: bytes) -> bytes:
    import zstandard

    return zstandard.ZstdCompressor(level=3).compress(data)


def _unpack(data: bytes) -> bytes:
    import zstandard

    return zstandard.ZstdDecompressor().decompress(data)


# --- chunks ---

_CHUNK = "chunk long, n_docs int, doc_ids binary, known_ids binary, held binary, sizes binary, starts binary, seq binary, words binary"


def _chunks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Documents to chunks; a chunk closes when it holds ``CHUNK_WORDS`` words."""
    task, number = TaskContext.get().partitionId(), 0
    parts: list[tuple] = []  # ids, held out, words, number and bytes of each document's words
    seen = 0

    def close() -> pa.RecordBatch:
        words = pa.concat_arrays([p[2] for p in parts]).dictionary_encode()
        every = [*words.dictionary.cast(pa.binary()).to_pylist(), END]
        counts, sizes = np.concatenate([p[3] for p in parts]), np.concatenate([p[4] for p in parts])
        starts = np.cumsum(counts + 1) - counts - 1
        is_end = np.zeros(int(counts.sum()) + len(counts), bool)
        is_end[starts + counts] = True
        seq = np.full(len(is_end), len(every) - 1, np.int32)
        seq[~is_end] = words.indices.to_numpy()
        often = np.argsort(-np.bincount(seq), kind="stable")  # numbers by frequency pack best
        rank = np.empty(len(often), np.int32)
        rank[often] = np.arange(len(often), dtype=np.int32)
        ids = pa.concat_arrays([p[0] for p in parts])
        row = (
            ids.fill_null(0).to_numpy().tobytes(), ids.is_valid().to_numpy(zero_copy_only=False).astype(np.uint8).tobytes(), np.concatenate([p[1] for p in parts]).astype(np.uint8).tobytes(),
            (sizes + counts + 1).tobytes(), starts.tobytes(), _pack(_planes(rank[seq], 4)), _pack(b"\n".join([every[k] for k in often.tolist()])),
        )
        return pa.RecordBatch.from_arrays([pa.array([(task << 24) + number]), pa.array([len(counts)], pa.int32()), *(pa.array([v], pa.binary()) for v in row)], [c.split()[0] for c in _CHUNK.split(", ")])

    for batch in slices(batches, 64):
        words, counts = arrow_words(batch.column(2))
        ends = np.cumsum(counts)
        total = np.concatenate([[0], np.cumsum(pc.binary_length(words).to_numpy().astype(np.int64))])
        parts.append((batch.column(0), batch.column(1).to_numpy(zero_copy_only=False), words, counts, total[ends] - total[ends - counts]))
        seen += len(words) + len(counts)
        if seen >= CHUNK_WORDS:
            yield close()
            parts, seen, number = [], 0, number + 1
    if parts:
        yield close()


def arrow_words(texts: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """The words of all texts, A-Z lower-cased, and their number in each text."""
    lists = pc.ascii_split_whitespace(pc.ascii_lower(texts.fill_null("")))
    words, n = lists.flatten(), pc.list_value_length(lists).to_numpy().astype(np.int64)
    full = pc.not_equal(words, "")
    of = np.repeat(np.arange(len(n)), n)
    return words.filter(full), np.bincount(of, full.to_numpy(zero_copy_only=False), len(n)).astype(np.int64)


class Chunk:
    """A chunk's arrays: words, their places in order, first words of documents, which of them are training words."""

    def __init__(self, row: dict):
        self.number, n = row["chunk"], row["n_docs"]
        self.doc_ids, self.known = np.frombuffer(row["doc_ids"], np.int64), np.frombuffer(row["known_ids"], np.uint8).view(bool)
        self.held, self.sizes, self.starts = np.frombuffer(row["held"], np.uint8).view(bool), np.frombuffer(row["sizes"], np.int64), np.frombuffer(row["starts"], np.int64)
        self.seq = _unplanes(_unpack(row["seq"]), np.int32, 4)
        self.words = _unpack(row["words"]).split(b"\n")
        lengths = np.diff(np.append(self.starts, len(self.seq)))
        self.doc = np.repeat(np.arange(n, dtype=np.int32), lengths)
        self.training = ~self.held[self.doc]
        self.first = np.zeros(len(self.seq), bool)
        self.first[self.starts] = True
        self.hashes = np.append(_hash_words(self.words), _BEGIN)
        self.marks = (self.hashes * _M2 >> np.uint64(64 - KEY_WORD)).astype(np.uint32)[self.seq]  # ``KEY_WORD`` bits of the words

    def before(self, back: int) -> np.ndarray:
        """The number of the word ``back`` words before each, ``len(words)`` before a document's start."""
        out = np.append(self.seq, np.int32(len(self.words)))
        for _ in range(back):
            out[1:-1] = out[:-2].copy()
            out[0] = len(self.words)
            out[:-1][self.first] = len(self.words)
        return out[:-1]

    def context(self, back: int) -> np.ndarray:
        """The hashed context of ``back`` words before each word."""
        h = self.hashes
        if back == 1:
            return _spread(h * _M1 + np.uint64(1))[self.before(1)]
        out = h[self.before(1)]
        out ^= (h * _M2 >> np.uint64(7))[self.before(2)]
        out *= _M1
        return _spread(out + np.uint64(2))

    def often(self) -> list[tuple[np.ndarray, np.ndarray]]:
        """What has more than a share of the chunk, and how often it occurs: pairs of words before, single words before, first bytes of words. Such contexts
        are counted by an aggregate, all others in their parts."""
        n = len(self.words) + 1
        one, two = self.before(1), self.before(2)
        times, least = np.bincount(one, minlength=n), max(64, len(self.seq) // (2 * HOT))
        big = times > least
        known, of_pair = np.unique(self.context(2)[big[one] & big[two]], return_counts=True)
        hashes = _spread(self.hashes * _M1 + np.uint64(1))
        begin, of_begin = np.unique(self.begins(), return_counts=True)
        some = of_begin > max(64, len(self.words) // (2 * HOT))
        return [(known[of_pair > least], of_pair[of_pair > least]), (hashes[big], times[big]), (begin[some], of_begin[some])]

    def begins(self) -> np.ndarray:
        """The words' first bytes as numbers."""
        return np.array(self.words, f"S{ORDERS - 2}").view(np.uint32).astype(np.uint64)

    def dealt_words(self, hot: np.ndarray, buckets: int) -> tuple[np.ndarray, np.ndarray]:
        """The words by bucket, and the buckets' edges. Words share a bucket with those that begin alike; where too
        many do, they are spread by the whole word."""
        begin = self.begins()
        h = _spread(begin * _M1 + np.uint64(9))
        if len(hot):
            h = np.where(np.isin(begin, hot), self.hashes[:-1], h)
        bucket = _part(h, buckets)
        order = _stable(bucket, buckets)
        return order, np.searchsorted(bucket[order], np.arange(buckets + 1))

    def keys(self, context: np.ndarray, some: np.ndarray) -> np.ndarray:
        """Keys of the words at ``some``: ``KEY_CONTEXT`` bits of the context and ``KEY_WORD`` of the word."""
        return ((context[some] & np.uint64((1 << KEY_CONTEXT) - 1)) << np.uint64(KEY_WORD)) | self.marks[some]

    def sent(self, context: np.ndarray, some: np.ndarray, parts: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The words' distinct (part, key) in order: keys, times in training texts, edges of the parts."""
        key, part = (self.keys(context, some) << np.uint64(1)) | self.training[some], _part(context[some], parts)
        if parts <= 1 << PART_BITS:
            both = np.sort(key | (part.astype(np.uint64) << np.uint64(64 - PART_BITS)))
            part, key = (both >> np.uint64(64 - PART_BITS)).astype(np.int64), both
        else:
            order = np.lexsort((key, part))
            part, key = part[order], key[order]
        line = key >> np.uint64(1)
        new = np.flatnonzero(np.concatenate([[True], (line[1:] != line[:-1]) | (part[1:] != part[:-1])])) if len(key) else np.zeros(0, np.int64)
        times = np.add.reduceat((key & np.uint64(1)).astype(np.int64), new) if len(new) else new
        return line[new], times, np.searchsorted(part[new], np.arange(parts + 1))

    def lines(self, context: np.ndarray, some: np.ndarray, parts: int) -> np.ndarray:
        """Each word's line among those that ``sent`` gives."""
        key, part = self.keys(context, some), _part(context[some], parts)
        line = np.empty(len(key), np.int32)
        if parts > 1 << 16:
            order = np.lexsort((key, part))
            new = np.concatenate([[True], (key[order][1:] != key[order][:-1]) | (part[order][1:] != part[order][:-1])])
            line[order] = np.cumsum(new) - 1
            return line
        # Dealt by part and the key's first bits, each deal is sorted with the words' numbers in the low bits.
        more = max(0, min(16 - max(1, parts - 1).bit_length(), 6))
        deal = ((part << more) | (key >> np.uint64(KEY_CONTEXT + KEY_WORD - more)).astype(np.int64)).astype(np.uint16)
        order = np.argsort(deal, kind="stable")
        edges = np.cumsum(np.bincount(deal, minlength=1 << 16)).tolist()
        at, n = 0, 0
        for end in edges:
            if end == at:
                continue
            mine = order[at:end]
            if end - at <= 1 << 16:
                both = np.sort((key[mine] << np.uint64(16)) | np.arange(end - at, dtype=np.uint64))
                same = both >> np.uint64(16)
                which = np.cumsum(np.concatenate([[0], same[1:] != same[:-1]]))
                line[mine[(both & np.uint64(0xFFFF)).astype(np.int64)]] = which + n
                n += int(which[-1]) + 1
            else:
                known, which = np.unique(key[mine], return_inverse=True)
                line[mine] = which + n
                n += len(known)
            at = end
        return line


def _part(h: np.ndarray, parts: int) -> np.ndarray:
    return (((h >> np.uint64(44)) * np.uint64(parts)) >> np.uint64(20)).astype(np.int64)


def _stable(part: np.ndarray, parts: int) -> np.ndarray:
    return np.argsort(part.astype(np.uint16) if parts <= 1 << 16 else part, kind="stable")


def _hot_index(context: np.ndarray, hot: np.ndarray) -> np.ndarray:
    """Each context's index in ``hot``, -1 for others."""
    out = np.full(len(context), -1)
    table = np.zeros(1 << 16, bool)
    table[(hot & np.uint64(0xFFFF)).astype(np.int64)] = True
    maybe = np.flatnonzero(table[(context & np.uint64(0xFFFF)).astype(np.int64)])
    if len(maybe):
        at = np.minimum(np.searchsorted(hot, context[maybe]), len(hot) - 1)
        out[maybe] = np.where(hot[at] == context[maybe], at, -1)
    return out


def _send_words(hot: np.ndarray, buckets: int):
    """The chunks' words with their numbers in training and in held-out texts, a row for each bucket."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                c = Chunk(row)
                order, edges = c.dealt_words(hot, buckets)
                times = np.bincount(c.seq, c.training, len(c.words)).astype(np.int64)[order]
                held = np.bincount(c.seq, ~c.training, len(c.words)).astype(np.int64)[order]
                words, edges = [c.words[k] for k in order.tolist()], edges.tolist()
                full = [(k, a, b) for k, (a, b) in enumerate(zip(edges, edges[1:], strict=False)) if a < b]
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array([k for k, _, _ in full], pa.int32()), pa.array([c.number] * len(full), pa.int64()), pa.array([_pack(b"\n".join(words[a:b])) for _, a, b in full], pa.binary()),
                        pa.array([_narrow(times[a:b]) for _, a, b in full], pa.binary()), pa.array([_narrow(held[a:b]) for _, a, b in full], pa.binary()),
                    ],
                    ["bucket", "chunk", "words", "times", "held"],
                )

    return run


_BUCKET = "bucket int, distinct long, known long, n_train long, n_held long, words binary, times binary, held binary, chunks binary, counts binary, places binary"


def _meet(table: pa.Table) -> pa.Table:
    """A bucket's distinct words in order, their numbers, and which of them each chunk sent."""
    lists = [_unpack(b).split(b"\n") for b in table.column("words").to_pylist()]
    counts = np.array(list(map(len, lists)), np.int64)
    every = sorted(set().union(*lists))
    index = {w: k for k, w in enumerate(every)}
    place = np.fromiter((index[w] for words in lists for w in words), np.int64, int(counts.sum()))
    times, held = (np.bincount(place, np.concatenate([_widen(b, n) for b, n in zip(table.column(c).to_pylist(), counts.tolist(), strict=True)]), len(every)).astype(np.int64) for c in ("times", "held"))
    row = (table.column("bucket")[0].as_py(), len(every), int((times > 0).sum()), int(times.sum()), int(held.sum()))
    blobs = (_pack(b"\n".join(every)), times.tobytes(), held.tobytes(), table.column("chunk").to_numpy().tobytes(), counts.tobytes(), _pack(_planes(place.astype(np.int32), 4)))
    kinds = [pa.int32(), *[pa.int64()] * 4]
    return pa.table([pa.array([v], k) for v, k in zip(row, kinds, strict=True)] + [pa.array([v], pa.binary()) for v in blobs], names=[c.split()[0] for c in _BUCKET.split(", ")])


def _bucket_words(row: dict, trained: bool = True) -> tuple[list[bytes], np.ndarray, np.ndarray]:
    words, times, held = _unpack(row["words"]).split(b"\n"), np.frombuffer(row["times"], np.int64), np.frombuffer(row["held"], np.int64)
    if trained:
        some = np.flatnonzero(times > 0)
        return [words[k] for k in some.tolist()], times[some], held[some]
    return words, times, held


# --- spelling ---


class Code:
    """A code tree over the 256 bytes: length, nodes and bits of each byte's path."""

    def __init__(self, counts: np.ndarray):
        floor = max(1.0, float(counts.sum()) / (1 << 14))
        heap = [(float(c) + floor, b, b) for b, c in enumerate(counts.tolist())]
        heapq.heapify(heap)
        parent, node = {}, 256
        while len(heap) > 1:
            (w0, _, a), (w1, _, b) = heapq.heappop(heap), heapq.heappop(heap)
            parent[a], parent[b] = (node, 0), (node, 1)
            heapq.heappush(heap, (w0 + w1, node, node))
            node += 1
        paths = []
        for b in range(256):
            path, at = [], b
            while at in parent:
                at, bit = parent[at]
                path.append((at, bit))
            paths.append(path[::-1])
        self.length = np.array(list(map(len, paths)), np.int64)
        self.nodes, self.bits = np.zeros((256, int(self.length.max())), np.uint64), np.zeros((256, int(self.length.max())), np.int8)
        for b, path in enumerate(paths):
            self.nodes[b, : len(path)] = [n for n, _ in path]
            self.bits[b, : len(path)] = [v for _, v in path]

    def decisions(self, flat: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Byte's index, depth, node and bit of every decision."""
        n = self.length[flat]
        at = np.repeat(np.arange(len(flat)), n)
        depth = np.arange(len(at)) - np.repeat(np.cumsum(n) - n, n)
        byte = flat[at]
        return at, depth, self.nodes[byte, depth], self.bits[byte, depth]


def spell(words: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """All bytes of ``words`` with their closing space, the word of each byte, its place, the hashes of its contexts (place, one to four bytes
    back) and of its prefix."""
    data = [w + b" " for w in words]
    length = np.fromiter(map(len, data), np.int64, len(data))
    flat = np.frombuffer(b"".join(data), np.uint8)
    wide = flat.astype(np.uint64)
    owner = np.repeat(np.arange(len(data)), length)
    starts = np.cumsum(length) - length
    place = np.arange(len(flat)) - starts[owner]
    context = np.empty((len(flat), ORDERS - 1), np.uint64)
    context[:, 0] = np.minimum(place, 15)
    last = np.zeros(len(flat), np.uint64)
    for k in range(1, ORDERS - 1):
        before = np.zeros(len(flat), np.uint64)
        before[k:] = wide[:-k] + np.uint64(1)
        before[place < k] = 0
        last = last | (before << np.uint64(9 * (k - 1)))
        context[:, k] = last
    for k in range(ORDERS - 1):
        context[:, k] = _spread(context[:, k] * _M1 + np.uint64(k + 1))
    prefix = np.zeros(len(flat), np.uint64)
    h, alive = np.zeros(len(data), np.uint64), np.arange(len(data))
    for i in range(int(length.max()) if len(length) else 0):
        alive = alive[length[alive] > i]
        at = starts[alive] + i
        prefix[at] = h[alive]
        h[alive] = _spread((h[alive] + wide[at] + np.uint64(1)) * _M1)
    return flat, owner, place, context, prefix


class Tables:
    """Counts of the hashed orders; their sizes follow the number of distinct words."""

    def __init__(self, words: int, counts: np.ndarray | None = None):
        grown = min(MOST_BITS, math.ceil(math.log2(max(2, 4 * words))))
        self.bits = (PLACES, *GROUP_BITS[:2], *(max(b, grown) for b in GROUP_BITS[2:]))
        self.offsets = np.concatenate([[0], np.cumsum([1 << b for b in self.bits])])
        self.shifts = np.array([64 - b for b in self.bits], np.uint64)
        self.counts = np.zeros((self.offsets[-1], 2), np.float32) if counts is None else counts

    def slots(self, context: np.ndarray, node: np.ndarray) -> np.ndarray:
        return (((context + (node * _M1)[:, None]) * _M2) >> self.shifts).astype(np.int64) + self.offsets[:-1]

    def add(self, code: Code, words: list[bytes], times: np.ndarray) -> None:
        flat, owner, _, context, _ = spell(words)
        at, _, node, bit = code.decisions(flat)
        slot = self.slots(context[at], node) * 2 + bit[:, None]
        weight = times[owner[at]].astype(np.float32)
        np.add.at(self.counts.reshape(-1), slot.ravel(), np.repeat(weight, slot.shape[1]))


def _sure(total: np.ndarray) -> np.ndarray:
    """How well a context is known, in four steps of its count's log."""
    return np.minimum(np.log2(1 + total) / np.float32(2.5), 3).astype(np.int64)


class Mixer:
    """Weights per gate and the adaptive corrections."""

    def __init__(self) -> None:
        self.weights = np.full((GATES, ORDERS), 0.3, np.float32)
        centers = 1 / (1 + np.exp(-np.linspace(-8, 8, BUCKETS)))
        self.fixes = np.stack([(1 - centers) * 4, centers * 4], axis=1)[None].repeat(ORDERS + 1, 0)
        self.steps = np.zeros(GATES)

    def mix(self, zeros: np.ndarray, ones: np.ndarray, depth: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Log-odds per order, gate, longest known order, mixed log-odds."""
        stretched = np.log((ones + np.float32(PRIOR)) / (zeros + np.float32(PRIOR)))
        total = zeros + ones
        known = total > 0.5
        order = np.where(known.any(axis=1), ORDERS - known[:, ::-1].argmax(axis=1), 0)
        sure = _sure(total[np.arange(len(total)), np.maximum(order - 1, 0)])
        gate = (order * 4 + sure) * DEPTHS + np.minimum(depth, DEPTHS - 1)
        return stretched, gate, order, np.clip(np.einsum("ij,ij->i", stretched, self.weights.take(gate, axis=0)), -12, 12)

    def learn(self, mix: tuple, bit: np.ndarray, weight: np.ndarray) -> None:
        """One step for every gate, in the direction of the coding error."""
        stretched, gate, order, mixed = mix
        error = (bit - 1 / (1 + np.exp(-mixed))) * weight
        mass = np.bincount(gate, weight, GATES)
        self.steps += mass > 0
        rate = RATE / np.sqrt(1 + self.steps / 16) / np.maximum(mass, 1)
        for o in range(ORDERS):
            self.weights[:, o] += rate * np.bincount(gate, error * stretched[:, o], GATES)
        bucket = order * BUCKETS + np.clip(np.rint((mixed + 8) * ((BUCKETS - 1) / 16)), 0, BUCKETS - 1).astype(np.int64)
        self.fixes += np.bincount(bucket * 2 + bit, weight, self.fixes.size).reshape(self.fixes.shape)

    def probability(self, mix: tuple) -> np.ndarray:
        """Of a one: the mixed and the refined estimate, averaged."""
        _, _, order, mixed = mix
        odds = (self.fixes[:, :, 1] / self.fixes.sum(axis=2)).astype(np.float32).ravel()
        at = np.clip((mixed + np.float32(8)) * np.float32((BUCKETS - 1) / 16), 0, np.float32(BUCKETS - 1.001))
        low = at.astype(np.int64)
        cell = order * BUCKETS + low
        refined = odds.take(cell) * (1 - (at - low)) + odds.take(cell + 1) * (at - low)
        return np.clip((1 / (1 + np.exp(-mixed)) + refined) / 2, 1e-6, 1 - 1e-6)


def cost_words(tables: Tables, code: Code, mixer: Mixer, words: list[bytes], times: np.ndarray, held: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """log10 probabilities of spelling ``words``: as a training word (one of its occurrences missing in the counts) and as a held-out one.
    Words that begin alike come together: the prefixes' counts are of ``words`` alone. The mixer goes on learning."""
    order = np.argsort(_spread(np.arange(1, len(words) + 1, dtype=np.uint64) * _M1))  # a fixed shuffle
    words, times, held = [words[k] for k in order], times[order], held[order]
    flat, owner, place, context, prefix = spell(words)
    at, depth, node, bit = code.decisions(flat)
    deep = np.flatnonzero(place[at] >= ORDERS - 2)  # shorter prefixes are contexts of the tables
    known, number = np.unique(_spread(prefix[at[deep]] + node[deep] * _M1), return_inverse=True)
    weight = times[owner[at]].astype(np.float64)
    pair = np.zeros((len(known) + 1, 2), np.float32)  # the last is of what has no prefix
    pair[:-1, 1] = np.bincount(number, weight[deep] * bit[deep], len(known))
    pair[:-1, 0] = np.bincount(number, weight[deep] * (1 - bit[deep]), len(known))
    of = np.full(len(at), len(known))
    of[deep] = number
    counts = tables.counts.view(np.complex64).ravel()  # both counts of a slot in one read

    both_prefix = pair.view(np.complex64).ravel()

    def inputs(s: slice) -> tuple[np.ndarray, np.ndarray]:
        both = np.empty((s.stop - s.start, ORDERS), np.complex64)
        both[:, :-1] = counts.take(tables.slots(context[at[s]], node[s]))
        both[:, -1] = both_prefix.take(of[s])
        return both.real, both.imag

    def without(zeros: np.ndarray, ones: np.ndarray, one: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        own = one.astype(np.float32)[:, None]
        return np.maximum(zeros - (1 - own), 0), np.maximum(ones - own, 0)

    word = owner[at]
    ends = np.searchsorted(word, np.arange(0, len(words) + WORD_BATCH, WORD_BATCH))
    batches = [slice(a, b) for a, b in zip(ends.tolist(), ends[1:].tolist(), strict=False) if b > a]
    out = np.zeros((2, len(words)))
    for k, s in enumerate([*batches[:WARM], *batches]):  # the first batches once more before anything is scored
        zeros, ones = inputs(s)
        scored, mix = k >= min(WARM, len(batches)), None
        for which, mine in ((0, weight[s] > 0), (1, held[word[s]] > 0)):
            if not mine.any() or which and not scored:
                continue
            here = slice(None) if mine.all() else mine
            some, one = (zeros[here], ones[here]), bit[s][here]
            seen = mixer.mix(*(some if which else without(*some, one)), depth[s][here])
            if scored:
                p = mixer.probability(seen)
                out[which] += np.bincount(word[s][here], np.log10(np.where(one == 1, p, 1 - p)), len(words))
            if not which:
                mix = seen, one, weight[s][here]
        if mix:
            mixer.learn(*mix)
    back = np.empty_like(order)
    back[order] = np.arange(len(order))
    return out[0][back], out[1][back]


def byte_counts(buckets: DataFrame) -> np.ndarray:
    """How often each byte is spelled in training texts; 256 sums."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(256)
        for batch in batches:
            for row in batch.to_pylist():
                words, times, _ = _bucket_words(row)
                data = [w + b" " for w in words]
                total += np.bincount(np.frombuffer(b"".join(data), np.uint8), np.repeat(times, list(map(len, data))).astype(float), 256)
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(256, dtype=np.int32)), pa.array(total)], ["byte", "n"])

    out = np.zeros(256)
    for row in buckets.select("words", "times", "held").mapInArrow(run, "byte int, n double").groupBy("byte").agg(F.sum("n").alias("n")).collect():
        out[row["byte"]] = row["n"]
    return out


def _sum_stripes(table: pa.Table) -> pa.Table:
    total = 0
    for b in table.column("counts"):  # one at a time
        total = total + _unplanes(_unpack(b.as_py()), np.int64, 5)
    return pa.table({"part": table.column("part")[:1], "stripe": table.column("stripe")[:1], "counts": pa.array([_pack(_planes(total, 5))])})


def count_tables(buckets: DataFrame, code: Code, distinct: int) -> Tables:
    """Tables from the words of all buckets. Tasks' tables are added in two levels, so that nothing gathers more than a root of them;
    the driver gets one table of a bounded size."""
    parts = buckets.rdd.getNumPartitions()
    fan = max(1, math.isqrt(parts))

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tables, part = Tables(distinct), TaskContext.get().partitionId() // fan
        for batch in batches:
            for row in batch.to_pylist():
                some, times, _ = _bucket_words(row)
                for a in range(0, len(some), WORD_BATCH):
                    tables.add(code, some[a : a + WORD_BATCH], times[a : a + WORD_BATCH])
        for a in range(0, len(tables.counts), STRIPE):
            stripe = tables.counts[a : a + STRIPE].ravel().astype(np.int64)
            if stripe.any():
                yield pa.RecordBatch.from_arrays([pa.array([part], pa.int64()), pa.array([a // STRIPE], pa.int32()), pa.array([_pack(_planes(stripe, 5))])], ["part", "stripe", "counts"])

    kind = "part long, stripe int, counts binary"
    once = buckets.select("words", "times", "held").mapInArrow(gather, kind).groupBy("part", "stripe").applyInArrow(_sum_stripes, kind)
    tables = Tables(distinct)
    for row in once.groupBy("stripe").applyInArrow(_sum_stripes, kind).collect():
        part = _unplanes(_unpack(row["counts"]), np.int64, 5).reshape(-1, 2)
        tables.counts[row["stripe"] * STRIPE : row["stripe"] * STRIPE + len(part)] = part
    return tables


def _cut(x: np.ndarray) -> bytes:
    """Floats without their lowest byte: some 1 in 60,000."""
    return _pack(_planes((x.astype(np.float32).view(np.uint32) >> np.uint32(8)).astype(np.uint32), 3))


def _uncut(blob: bytes) -> np.ndarray:
    return (_unplanes(_unpack(blob), np.uint32, 3) << np.uint32(8)).view(np.float32).astype(np.float64)


def word_answers(buckets: DataFrame, distinct: int) -> DataFrame:
    """For every chunk and bucket, in the order in which the chunk sent its words: their numbers in training texts and both costs."""
    code = Code(byte_counts(buckets))
    tables = count_tables(buckets, code, distinct)
    shared = buckets.sparkSession.sparkContext.broadcast((tables.counts, code))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts, code = shared.value
        tables = Tables(distinct, counts)
        for batch in batches:
            for row in batch.to_pylist():
                mixer, (words, times, held) = Mixer(), _bucket_words(row, trained=False)
                costs = [cost_words(tables, code, mixer, words[a : a + BLOCK_WORDS], times[a : a + BLOCK_WORDS], held[a : a + BLOCK_WORDS]) for a in range(0, len(words), BLOCK_WORDS)]
                trained, other = (np.concatenate([c[k] for c in costs]) for k in range(2))
                chunks, ends = np.frombuffer(row["chunks"], np.int64), np.cumsum(np.frombuffer(row["counts"], np.int64))
                places = np.split(_unplanes(_unpack(row["places"]), np.int32, 4), ends[:-1])
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(chunks), pa.array(np.full(len(chunks), -1 - row["bucket"], np.int32)), pa.array([_narrow(times[k]) for k in places], pa.binary()), pa.array([_cut(trained[k]) for k in places], pa.binary()),
                        pa.array([_cut(other[k]) for k in places], pa.binary()), pa.array([np.packbits((times + held)[k] > LEAST_ASKED).tobytes() for k in places], pa.binary()),
                    ],
                    ["chunk", "g", "a", "b", "c", "d"],
                )

    return buckets.mapInArrow(run, "chunk long, g int, a binary, b binary, c binary, d binary")


# --- calls ---


def circumstances(n: np.ndarray, most: np.ndarray) -> np.ndarray:
    """A context's cell: how often it occurred (five steps, or unknown) and the share of what followed most often."""
    size = np.minimum(np.floor(np.log2(np.maximum(n, 1))), 5).astype(np.int64)
    share = most / np.maximum(n, 1)
    sure = (share >= 0.25).astype(np.int64) + (share >= 0.5) + (share >= 0.75) + (share >= 1)
    return np.where(n > 0, 1 + size * 5 + sure, 0)


def states(key: np.ndarray, times: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For every line (key, times), lines of equal keys counting together: the state of a word there that is in a training text (itself missing
    once in the counts) and of one that is not. A state is 2 * cell, and 1 more if the context calls for the line's word."""
    order = np.argsort(key, kind="stable")
    k, t = key[order], times[order]
    starts = np.flatnonzero(np.concatenate([[True], k[1:] != k[:-1]])) if len(k) else np.zeros(0, np.int64)
    if not len(starts):
        return np.zeros(0, np.uint8), np.zeros(0, np.uint8)
    kk, c = k[starts], np.add.reduceat(t, starts)
    context = kk >> np.uint64(KEY_WORD)
    begins = np.flatnonzero(np.concatenate([[True], context[1:] != context[:-1]]))
    which = np.repeat(np.arange(len(begins)), np.diff(np.append(begins, len(kk))))
    rank = (c.astype(np.uint64) << np.uint64(KEY_WORD)) | (_MARK - (kk & _MARK))
    top = np.maximum.reduceat(rank, begins)
    is_top = rank == top[which]
    second = np.maximum.reduceat(np.where(is_top, np.uint64(0), rank), begins)
    trained, held = of_context(rank, np.add.reduceat(c, begins)[which], top[which], second[which])
    line = np.repeat(np.arange(len(kk)), np.diff(np.append(starts, len(k))))
    back = np.empty(len(k), np.int64)
    back[order] = line
    return trained[back], held[back]


def of_context(rank: np.ndarray, n: np.ndarray, top: np.ndarray, second: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Both states of words from their ranks (times, then the lesser word), and their contexts' total, highest and second rank."""
    one = np.uint64(1 << KEY_WORD)
    most, next_ = (top >> np.uint64(KEY_WORD)).astype(np.int64), (second >> np.uint64(KEY_WORD)).astype(np.int64)
    is_top = (rank == top) & (most > 0)
    held = circumstances(n, most) * 2 + is_top
    left = np.where(is_top, top - np.where(most > 0, one, np.uint64(0)), top)
    stays = is_top & (left > second) & (most > 1)
    after = np.where(is_top, np.where(stays, most - 1, next_), most)
    trained = circumstances(np.maximum(n - 1, 0), after) * 2 + stays
    return trained.astype(np.uint8), held.astype(np.uint8)


def often(chunks: DataFrame) -> tuple[list[np.ndarray], np.ndarray]:
    """Contexts, two words back and one, that stand for over a thousandth of all words (and some below); first bytes that over a thousandth of the chunks'
    words share. Chunks name what has a fourth of such a share of theirs, and what these name must be half of it, so there are fewer than ``HOT`` of each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                c = Chunk(row)
                sizes = [(np.zeros(1, np.uint64), np.array([len(c.seq)])), (np.zeros(1, np.uint64), np.array([len(c.words)]))]
                for o, (what, n) in enumerate([*c.often(), *sizes]):
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(n), o, np.int32)), pa.array(what.view(np.int64)), pa.array(n)], ["o", "what", "n"])

    found = materialize(chunks.mapInArrow(run, "o int, what long, n long").groupBy("o", "what").agg(F.sum("n").alias("n")), "often")
    size = {r["o"]: r["n"] for r in found.where("o >= 3").collect()}
    words, lines = size.get(3, 0), size.get(4, 0)
    rows = found.where(((F.col("o") < 2) & (F.col("n") > words // HOT)) | ((F.col("o") == 2) & (F.col("n") > lines // HOT))).collect()
    of = lambda o: np.array(sorted(r["what"] & (1 << 64) - 1 for r in rows if r["o"] == o), np.uint64)
    return [of(0), of(1)], of(2)


def hot_calls(chunks: DataFrame, hot: list[np.ndarray]) -> list[dict[str, np.ndarray]]:
    """Per order, total, highest and second rank of every hot context: a few numbers each, from an aggregate over (context, word)."""
    none = [{"context": h, "n": np.zeros(len(h), np.int64), "top": np.zeros(len(h), np.uint64), "second": np.zeros(len(h), np.uint64)} for h in hot]
    if not any(map(len, hot)):
        return none

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                c = Chunk(row)
                for o in range(2):
                    context = c.context(2 - o)
                    at = _hot_index(context, hot[o])
                    some = (at >= 0) & c.training
                    pair, n = np.unique((at[some] << KEY_WORD) | c.marks[some].astype(np.int64), return_counts=True)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(n), o, np.int32)), pa.array((pair >> KEY_WORD).astype(np.int32)), pa.array((pair & int(_MARK)).astype(np.int32)), pa.array(n)], ["o", "at", "word", "n"])

    lines = chunks.mapInArrow(run, "o int, at int, word int, n long").groupBy("o", "at", "word").agg(F.sum("n").alias("n"))
    rank = (F.shiftleft("n", KEY_WORD) + (F.lit(int(_MARK)) - F.col("word"))).alias("rank")
    lines = materialize(lines, "hot-lines")
    top = lines.select("o", "at", "n", rank).groupBy("o", "at").agg(F.sum("n").alias("n"), F.max("rank").alias("top"))
    second = lines.select("o", "at", rank).join(F.broadcast(top.select("o", "at", "top")), ["o", "at"]).where("rank < top").groupBy("o", "at").agg(F.max("rank").alias("second"))
    for r in top.join(second, ["o", "at"], "left").collect():  # fewer than HOT an order
        of = none[r["o"]]
        of["n"][r["at"]], of["top"][r["at"]], of["second"][r["at"]] = r["n"], r["top"], r["second"] or 0
    return none


def _cold(context: np.ndarray, hot: np.ndarray) -> np.ndarray:
    """Words whose contexts travel: those that are not hot."""
    return np.flatnonzero(_hot_index(context, hot) < 0)


def _send(hot: list[np.ndarray], parts: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                c = Chunk(row)
                for o in range(2):
                    context = c.context(2 - o)
                    key, times, edges = c.sent(context, _cold(context, hot[o]), parts)
                    full = [p for p in range(parts) if edges[p] < edges[p + 1]]
                    cut = [slice(edges[p], edges[p + 1]) for p in full]
                    yield pa.RecordBatch.from_arrays(
                        [pa.array([o * parts + p for p in full], pa.int32()), pa.array([c.number] * len(full), pa.int64()), pa.array([_planes(key[x], KEY_BYTES) for x in cut], pa.binary()), pa.array([_narrow(times[x]) for x in cut], pa.binary())],
                        ["g", "chunk", "keys", "times"],
                    )

    return run


_BACK = "chunk long, g int, a binary, b binary"


def _answer(table: pa.Table) -> pa.Table:
    keys = [_unplanes(b, np.uint64, KEY_BYTES) for b in table.column("keys").to_pylist()]
    times = [_widen(b, len(k)) for b, k in zip(table.column("times").to_pylist(), keys, strict=True)]
    ends = np.cumsum(list(map(len, keys)))
    trained, held = (np.split(s, ends[:-1]) for s in states(np.concatenate(keys), np.concatenate(times)))
    return pa.table({"chunk": table.column("chunk"), "g": table.column("g"), "a": pa.array([_pack(s.tobytes()) for s in trained]), "b": pa.array([_pack(s.tobytes()) for s in held])})


def calls_of(chunk: Chunk, got: dict[int, tuple], hot: list[dict[str, np.ndarray]], parts: int, asked: np.ndarray) -> list[np.ndarray]:
    """The state of every word of the chunk in the context of two words and of one; ``asked`` tells of the chunk's words, and last of a document's start,
    whether they are asked alone."""
    out = []
    for o in range(2):
        context = chunk.context(2 - o)
        state = np.zeros(len(context), np.uint8)
        some = _cold(context, hot[o]["context"])
        line = chunk.lines(context, some, parts)
        both = [np.frombuffer(b"".join(_unpack(got[o * parts + p][k]) for p in range(parts) if o * parts + p in got), np.uint8) for k in range(2)]
        for k, mine in ((0, chunk.training[some]), (1, ~chunk.training[some])):
            state[some[mine]] = both[k][line[mine]]
        at = _hot_index(context, hot[o]["context"])
        some = np.flatnonzero(at >= 0)
        if len(some):
            top, second, n = (hot[o][c][at[some]] for c in ("top", "second", "n"))
            # All that matters of a word is whether it is the top one.
            rank = np.where((top & _MARK) == _MARK - chunk.marks[some], top, np.uint64(0))
            trained, held = of_context(rank, n, top, second)
            state[some] = np.where(chunk.training[some], trained, held)
        out.append(np.where(asked[chunk.before(1)], state, 0).astype(np.uint8) if o else state)
    return out


def situations(two: np.ndarray, one: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Where calls are decided, twice the situation plus the outcome, and which words are spelled. A situation is the order, both cells and
    how many words before were called in a row (up to three)."""
    called = ((two & 1) | (one & 1)).astype(bool)
    before = np.concatenate([[False], called[:-1]]) & ~first
    run, streak = before.astype(np.int32), before
    for _ in range(2):
        streak = before & np.concatenate([[False], streak[:-1]]) & ~first
        run += streak
    base = ((two >> 1).astype(np.int32) * CELLS + (one >> 1)) * RUNS + run
    hit_two = (two > 1) & ((two & 1) == 1)
    ask_two, ask_one = np.flatnonzero(two > 1), np.flatnonzero(~hit_two & (one > 1))
    code = np.concatenate([2 * base[ask_two] + hit_two[ask_two], 2 * base[ask_one] + SITUATIONS + (one[ask_one] & 1)])
    return np.concatenate([ask_two, ask_one]).astype(np.int32), code, ~hit_two & ~((one > 1) & ((one & 1) == 1))


_DOCS = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, spelled double, n_bytes long, codes binary, times binary"


def _documents(n: int, v: int, n_docs: int, hot: list[dict[str, np.ndarray]], hot_begins: np.ndarray, parts: int):
    norm = np.log10(float(n + v + 1))

    def run(table: pa.Table) -> pa.Table:
        got, row = {}, None
        for r in table.to_pylist():
            if r["g"] is None:
                row = r
            else:
                got[r["g"]] = (r["a"], r["b"], r["c"], r["d"])
        c = Chunk(row)
        order, edges = c.dealt_words(hot_begins, parts)
        count, cost, held_cost = np.zeros(len(c.words), np.int64), np.zeros(len(c.words)), np.zeros(len(c.words))
        asked = np.append(np.zeros(len(c.words), bool), n_docs > LEAST_ASKED)
        for k in range(parts):
            some = order[edges[k] : edges[k + 1]]
            if len(some):
                a, b, other, alone = got[-1 - k]
                asked[some] = np.unpackbits(np.frombuffer(alone, np.uint8), count=len(some)).view(bool)
                count[some], cost[some], held_cost[some] = _widen(a, len(some)), _uncut(b), _uncut(other)
        m = len(c.doc_ids)
        total = lambda of_word, some=slice(None): np.bincount(c.doc[some], of_word[c.seq[some]], m)
        known, base = total((count > 0).astype(float)), total(np.log10(count + 1.0) - norm)
        at, code, spelled = situations(*calls_of(c, got, hot, parts, asked), c.first)
        spell_cost = total(cost, np.flatnonzero(spelled & c.training)) + total(held_cost, np.flatnonzero(spelled & ~c.training))
        pair, times = np.unique(c.doc[at].astype(np.int64) * (2 * SITUATIONS) + code, return_counts=True)
        edges = np.searchsorted(pair, np.arange(m + 1) * (2 * SITUATIONS))
        codes = (pair % (2 * SITUATIONS)).astype(np.uint16)
        return pa.table({
            "doc_id": pa.array(c.doc_ids, mask=~c.known), "held_out": pa.array(c.held), "n_tokens": pa.array(np.diff(np.append(c.starts, len(c.seq)))),
            "n_known": pa.array(known.astype(np.int64)), "train_tokens": pa.array(np.full(m, n)), "base_score": pa.array(base),
            "spelled": pa.array(spell_cost), "n_bytes": pa.array(c.sizes),
            "codes": pa.array([codes[a:b].tobytes() for a, b in zip(edges, edges[1:], strict=False)], pa.binary()),
            "times": pa.array([_narrow(times[a:b]) for a, b in zip(edges, edges[1:], strict=False)], pa.binary()),
        })

    return run


def call_model(counts: np.ndarray, rounds: int = 60) -> np.ndarray:
    """log10 probability of each (situation, outcome) from their counts. Four predictors look at the situation: the cell of two words, that of one,
    both, the run with both sizes; weights are gated by order and run and follow the error; last, each situation's own counts refine."""
    hits = counts.reshape(-1, 2)
    at = np.arange(SITUATIONS)
    run, one, two, order = at % RUNS, at // RUNS % CELLS, at // (RUNS * CELLS) % CELLS, at // (SITUATIONS // 2)
    size = lambda cell: np.where(cell > 0, 1 + (cell - 1) // 5, 0)
    views = (order * CELLS + two, order * CELLS + one, (order * CELLS + two) * CELLS + one, ((order * RUNS + run) * 7 + size(two)) * 7 + size(one))
    x = np.empty((SITUATIONS, len(views)))
    for k, view in enumerate(views):
        no, yes = np.bincount(view, hits[:, 0]), np.bincount(view, hits[:, 1])
        x[:, k] = np.log((yes + PRIOR) / (no + PRIOR))[view]
    gate, weights = order * RUNS + run, np.full((2 * RUNS, len(views)), 0.25)
    n = hits.sum(axis=1)
    mass = np.maximum(np.bincount(gate, n, 2 * RUNS), 1)
    for step in range(rounds):
        p = 1 / (1 + np.exp(-np.clip((x * weights[gate]).sum(axis=1), -12, 12)))
        error = hits[:, 1] - n * p
        for k in range(len(views)):
            weights[:, k] += 0.3 / math.sqrt(1 + step / 8) * np.bincount(gate, error * x[:, k], 2 * RUNS) / mass
    p = 1 / (1 + np.exp(-np.clip((x * weights[gate]).sum(axis=1), -12, 12)))
    refined = np.clip((hits[:, 1] + 16 * p) / (n + 16), 1e-6, 1 - 1e-6)
    return np.log10(np.stack([1 - refined, refined], axis=1)).ravel()


def _histogram(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total = np.zeros(2 * SITUATIONS, np.int64)
    for batch in batches:
        for codes, times in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            total[np.frombuffer(codes, np.uint16)] += _widen(times, len(codes) // 2)
    known = np.flatnonzero(total)
    yield pa.RecordBatch.from_arrays([pa.array(known.astype(np.int32)), pa.array(total[known])], ["code", "n"])


_SCORED = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double, bits_per_byte double"


def parts_for(partitions: int, chunks: int) -> int:
    """Parts that contexts, and buckets that words, are dealt to: two a chunk or a task, whichever are more. A task may make many chunks (large files), and a
    part gets its share of the lines of all of them, so its size follows a chunk's only where parts follow the number of chunks."""
    return min(MOST_PARTS, max(8, 2 * partitions, 2 * chunks))


def score(docs: DataFrame, held_out: Column) -> DataFrame:
    """One row per row of ``docs``: doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score and bits_per_byte (of the words, each
    with a space, and the end)."""
    spark = docs.sparkSession
    with passing_tables(spark):
        read = docs.select(F.col("doc_id").cast("long"), held_out.alias("held_out"), "text")
        chunks = materialize(read.mapInArrow(_chunks, _CHUNK), "chunks")
        n_chunks, n_docs = (int(x) for x in chunks.agg(F.count(F.lit(1)), F.coalesce(F.sum("n_docs"), F.lit(0))).first())
        parts = parts_for(read.rdd.getNumPartitions(), n_chunks)
        hot, hot_begins = often(chunks)
        sent = chunks.mapInArrow(_send_words(hot_begins, parts), "bucket int, chunk long, words binary, times binary, held binary")
        buckets = materialize(sent.groupBy("bucket").applyInArrow(_meet, _BUCKET), "word-buckets")
        n, v, distinct = (int(x) for x in buckets.agg(*(F.coalesce(F.sum(c), F.lit(0)) for c in ("n_train", "known", "distinct"))).first())
        calls = hot_calls(chunks, hot)
        called = chunks.mapInArrow(_send(hot, parts), "g int, chunk long, keys binary, times binary").groupBy("g").applyInArrow(_answer, _BACK)
        called = materialize(called, "called")  # the exchanged keys go before answers and chunks are exchanged
        rest = chunks.unionByName(called, allowMissingColumns=True).unionByName(word_answers(buckets, distinct), allowMissingColumns=True)
        documents = materialize(rest.groupBy("chunk").applyInArrow(_documents(n, v, n_docs, calls, hot_begins, parts), _DOCS), "scored", stays=True)
    counts = np.zeros(2 * SITUATIONS)
    seen = documents.where("not held_out").select("codes", "times").mapInArrow(_histogram, "code int, n long").groupBy("code").agg(F.sum("n").alias("n"))
    for row in seen.collect():  # as many lines as there are situations, at most
        counts[row["code"]] = row["n"]
    shared = spark.sparkContext.broadcast(call_model(counts))

    def finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            called = [float(shared.value[np.frombuffer(c, np.uint16)] @ _widen(t, len(c) // 2)) for c, t in zip(batch.column("codes").to_pylist(), batch.column("times").to_pylist(), strict=True)]
            total = batch.column("spelled").to_numpy() + np.array(called, float)
            per_byte = -total * math.log2(10) / batch.column("n_bytes").to_numpy()
            yield pa.RecordBatch.from_arrays([*batch.columns[:6], pa.array(total), pa.array(per_byte)], [c.split()[0] for c in _SCORED.split(", ")])

    return documents.mapInArrow(finish, _SCORED)
