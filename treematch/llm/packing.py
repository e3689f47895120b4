"""Best-fit packing of documents into sequences by bin completion with branch and bound.

Documents become pieces of at most ``room`` tokens (only longer documents are cut; the first piece takes what is
left over). Full pieces are sequences of their own. The others are dealt by a hash to groups of bounded size; in
each group:

* best fit in decreasing order gives the incumbent, the waste of all lengths gives a bound;
* when a gap is left, sequences are completed one by one around the largest piece that is left: its
  undominated fillings (none can swap members for longer ones that still fit) are tried, those of least
  waste first, of any number of pieces; a branch is cut when its waste can no longer beat the incumbent. ``nodes`` and two more for
  each sequence limit the search, the incumbent stands when they run out.

* where a gap is still left, the emptiest sequences and some others are opened and completed again, tens to hundreds at a time, in
  which the search can reach the end.

Lengths are few, so the search works on counts by length and not on pieces.

Defined results: a null or empty text is a piece of the end id alone; rows that repeat an id are separate
documents; an empty table gives no rows."""

from __future__ import annotations

import zlib
from bisect import bisect_left, bisect_right, insort
from collections.abc import Iterator
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treematch.llm.common import materialize, slices
from treematch.llm.encoding import byte_encoder

ROOM = 2048
GROUP = 20_000
NODES = 20_000
REOPEN = (30, 100, 300)  # sequences that are opened again at a time
ROUNDS = 3


def cut(n: int, room: int = ROOM) -> list[tuple[int, int]]:
    """(start, length) of a document's pieces."""
    first = n % room or min(n, room)
    return [(0, first), *((at, room) for at in range(first, n, room))]


def best_fit(lengths: list[int], room: int = ROOM) -> list[list[int]]:
    """Largest first, each into the fullest sequence that has room."""
    bins: list[list[int]] = []
    open_: list[tuple[int, int]] = []  # room left, sequence
    for n in sorted(lengths, reverse=True):
        k = bisect_left(open_, (n, -1))
        if k < len(open_):
            left, b = open_.pop(k)
            bins[b].append(n)
        else:
            left, b = room, len(bins)
            bins.append([n])
        if left > n:
            insort(open_, (left - n, b))
    return bins


def lower_bound(lengths: list[int], room: int = ROOM) -> int:
    """The most that any threshold shows: pieces above room - k are alone, those above room / 2 can share none, the rest needs its sum."""
    asc = sorted(lengths)
    sums = np.concatenate([[0], np.cumsum(asc)])
    best = -(-int(sums[-1]) // room)
    for k in sorted({n for n in asc if n <= room // 2}):
        alone, big, small = bisect_right(asc, room - k), bisect_right(asc, room // 2), bisect_left(asc, k)
        spare = (alone - big) * room - int(sums[alone] - sums[big])
        best = max(best, len(asc) - big + max(0, -(-(int(sums[big] - sums[small]) - spare) // room)))
    return best


def fillings(room_left: int, counts: dict[int, int], waste: int = ROOM) -> Iterator[tuple[int, ...] | None]:
    """All undominated multisets of lengths that fit, of any number of pieces, fullest first, one at a time. A filling is dominated when one
    more piece fits or a member can be swapped for a longer one; None stands in its place, so that the search can count it. Those that leave more
    than ``waste`` are left out. ``counts`` is read at once. First come exact fits of one and two pieces; the
    others follow the sums that can be reached, which are the bits of an integer, with the shortest pieces first, so that short
    and long ones meet."""
    lengths = sorted(n for n, c in counts.items() if c and n <= room_left)
    have = {n: counts[n] for n in lengths}
    if not lengths:
        if room_left <= waste:
            yield ()
        return
    if room_left in have:
        yield (room_left,)
    for n in reversed(lengths):
        m = room_left - n
        if m > n:
            break
        if m in have and (m < n or have[n] > 1):
            yield n, m
    mask, reach = (1 << (room_left + 1)) - 1, [1]
    for n in reversed(lengths):
        r, left, step = reach[-1], min(have[n], room_left // n), 1
        while left:
            by = min(step, left)
            r |= (r << (n * by)) & mask
            left, step = left - by, step * 2
        reach.append(r)

    def of_sum(total: int, k: int) -> Iterator[tuple[int, ...]]:
        """Multisets of the ``k`` longest lengths with that sum; no step leads nowhere."""
        if not total:
            yield ()
            return
        while k and reach[k] >> total & 1:
            n = lengths[-k]
            for c in range(min(have[n], total // n), 0, -1):
                if reach[k - 1] >> (total - n * c) & 1:
                    for rest in of_sum(total - n * c, k - 1):
                        yield (*rest, *(n,) * c)
            k -= 1

    def free(low: int, high: int, used: tuple[int, ...]) -> bool:
        """Whether a piece above ``low`` and up to ``high`` is left over."""
        return any(have[n] > used.count(n) for n in lengths[bisect_right(lengths, low) : bisect_right(lengths, high)])

    for total in range(room_left, max(0, room_left - waste - 1), -1):
        if reach[-1] >> total & 1:
            spare = room_left - total
            for f in of_sum(total, len(lengths)):
                if spare == 0 and len(f) <= 2:
                    continue
                yield None if spare and (free(0, spare, f) or any(free(n, n + spare, f) for n in set(f))) else f


def complete_bins(lengths: list[int], room: int = ROOM, nodes: int = NODES) -> list[list[int]]:
    """Sequences of ``lengths``: best fit, bettered by bin completion where a gap to the bound is left."""
    incumbent, bound = best_fit(lengths, room), lower_bound(lengths, room)
    if len(incumbent) <= bound:
        return incumbent
    counts: dict[int, int] = {}
    for n in lengths:
        counts[n] = counts.get(n, 0) + 1
    distinct, total, budget = sorted(counts), sum(lengths), nodes + 2 * len(incumbent)
    done: list[list[int]] = []
    waste = 0
    stack: list[list[int]] = []  # per sequence: fillings tried, -1 for none; waste before

    def take(n: int, by: int) -> None:
        old = counts.get(n, 0)
        counts[n] = old - by
        if not counts[n]:
            distinct.pop(bisect_left(distinct, n))
        elif not old:
            insort(distinct, n)

    def undo() -> None:
        for n in done.pop():
            take(n, -1)

    def option(tried: int, spare: int) -> tuple[tuple[int, ...] | None, int]:
        """The next filling around the largest piece, and how many were passed; made anew, so that open sequences hold no lists."""
        nonlocal budget
        big, found, at = distinct[-1], None, 0
        take(big, 1)
        for f in fillings(room - big, counts, spare):
            budget, at = budget - 1, at + 1
            if at > tried and f is not None:
                found = (big, *f)
            if found or budget <= 0:
                break
        take(big, -1)
        return found, at

    while True:
        if not distinct:
            if len(done) < len(incumbent):
                incumbent = [list(b) for b in done]
            if len(incumbent) <= bound:
                return incumbent
        # What is packed may waste too much to need fewer sequences.
        open_ = bool(distinct) and total + waste <= (len(incumbent) - 1) * room
        stack.append([0 if open_ else -1, waste])
        chosen = None
        while stack:
            while len(done) >= len(stack):
                undo()
            top = stack[-1]
            waste = top[1]
            if top[0] >= 0 and total + waste <= (len(incumbent) - 1) * room:
                if budget <= 0:
                    return incumbent
                chosen, top[0] = option(top[0], (len(incumbent) - 1) * room - total - waste)
                if chosen is not None:
                    break
            stack.pop()
        if chosen is None:
            return incumbent
        for n in chosen:
            take(n, 1)
        done.append(list(chosen))
        waste += room - sum(chosen)


def reopened(bins: list[list[int]], room: int = ROOM, nodes: int = NODES, rounds: int = ROUNDS) -> list[list[int]]:
    """``bins`` again, as long as a gap to the bound is left: the emptiest sequences and as many others, drawn by a fixed seed, are opened and
    completed anew, some tens at first, then hundreds; what needs fewer sequences stays."""
    bound, rng = lower_bound([n for b in bins for n in b], room), np.random.default_rng(7)
    for size in REOPEN * rounds:
        if len(bins) <= bound:
            break
        bins = sorted(bins, key=sum)
        worst = min(size // 2, len(bins))
        others = rng.choice(len(bins) - worst, min(size - worst, len(bins) - worst), replace=False) + worst
        picked = {*range(worst), *others.tolist()}
        new = complete_bins([n for k in sorted(picked) for n in bins[k]], room, nodes)
        if len(new) < len(picked):
            bins = [b for k, b in enumerate(bins) if k not in picked] + new
    return bins


def pieces(docs: DataFrame, tokenizer: str, end_id: int = 0, room: int = ROOM) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 for every piece of every document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, tail = byte_encoder(tokenizer), np.array([end_id], "<u4").tobytes()
        for batch in slices(batches):
            out: tuple[list, ...] = ([], [], [], [], [])
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                ids = encode(text) + tail
                for k, (at, n) in enumerate(cut(len(ids) // 4, room)):
                    for column, value in zip(out, (doc_id, k, at, n, zlib.crc32(ids[4 * at : 4 * (at + n)])), strict=True):
                        column.append(value)
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(out, kinds, strict=True)], ["doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long")


def _pack_group(room: int, nodes: int):
    def run(table: pa.Table) -> pa.Table:
        order = table.sort_by([("length", "ascending"), ("doc_id", "ascending"), ("piece", "ascending"), ("ids_crc32", "ascending")])
        length = order.column("length").to_pylist()
        at: dict[int, list[int]] = {}
        for k in range(len(length) - 1, -1, -1):
            at.setdefault(length[k], []).append(k)
        sequence, offset = np.zeros(len(length), np.int64), np.zeros(len(length), np.int64)
        for b, members in enumerate(reopened(complete_bins(length, room, nodes), room, nodes)):
            place = 0
            for n in members:
                k = at[n].pop()
                sequence[k], offset[k] = b, place
                place += n
        group = order.column("__tm_group").to_numpy()
        out = {c: order.column(c) for c in ("doc_id", "piece", "start", "length", "ids_crc32")}
        return pa.table(out | {"sequence_id": pa.array(((group + 1) << 32) + sequence), "offset": pa.array(offset)})

    return run


def pack(docs: DataFrame, tokenizer: str, end_id: int = 0, room: int = ROOM, group: int = GROUP, nodes: int = NODES) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset for every piece. Ids of full pieces' sequences
    are negative, those of group g begin at (g + 1) * 2^32. About ``group`` pieces meet in one task."""
    rows = materialize(pieces(docs, tokenizer, end_id, room), "pieces")
    full, part = rows.where(F.col("length") == room), rows.where(F.col("length") < room)
    groups = max(1, -(-part.count() // group))
    key = F.xxhash64("doc_id", "piece", "start", "length", "ids_crc32")
    # The salt keeps rows that repeat one another apart as well.
    dealt = part.withColumn("__tm_group", F.pmod(key + F.monotonically_increasing_id(), F.lit(groups)))
    packed = dealt.groupBy("__tm_group").applyInArrow(_pack_group(room, nodes), "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")
    alone = full.select("*", (-1 - F.monotonically_increasing_id()).alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    return packed.unionByName(alone)
