"""Bin completion where a sequence holds many pieces."""

import random
from itertools import combinations

from treematch.llm import packing


def test_short_pieces_reach_the_bound():
    rng = random.Random(1)
    lengths = [rng.randint(300, 499) for _ in range(2000)]
    bins = packing.complete_bins(lengths)
    assert sorted(n for b in bins for n in b) == sorted(lengths) and max(map(sum, bins)) <= 2048
    assert len(bins) <= 1.01 * packing.lower_bound(lengths) < len(packing.best_fit(lengths))


def test_fillings_are_all_undominated_ones():
    rng = random.Random(2)
    for _ in range(40):
        pieces = sorted(rng.randint(1, 12) for _ in range(9))
        counts = {n: pieces.count(n) for n in pieces}
        room = rng.randint(1, 40)
        every = {tuple(sorted(c, reverse=True)) for k in range(10) for c in combinations(pieces, k) if sum(c) <= room}
        want = set()
        for f in every:
            spare = [n for n in counts if counts[n] > f.count(n)]
            left = room - sum(f)
            if not any(n <= left or any(m < n <= m + left for m in f) for n in spare):
                want.add(f)
        got = [f for f in packing.fillings(room, counts) if f is not None]
        assert len(got) == len(set(got)) and {tuple(sorted(f, reverse=True)) for f in got} == want
        assert [sum(f) for f in got] == sorted(map(sum, got), reverse=True)


def test_nearly_all_perfect_packings_are_found():
    rng, found = random.Random(5), 0
    for _ in range(30):
        lengths, n = [], rng.randint(8, 12)
        for _ in range(n):
            cuts = sorted(rng.sample(range(1, 2048), rng.randint(2, 5)))
            lengths += [b - a for a, b in zip([0, *cuts], [*cuts, 2048], strict=True)]
        got = len(packing.reopened(packing.complete_bins(lengths)))
        assert n <= got <= len(packing.best_fit(lengths))
        found += got == n
    assert found >= 27  # the search is bounded


def least_sequences(lengths, room):
    """Exhaustive: every piece into each open sequence or a new one."""
    best = len(lengths)

    def place(k, left):
        nonlocal best
        if len(left) >= best:
            return
        if k == len(lengths):
            best = len(left)
            return
        for i in sorted({left.index(x) for x in left if x >= lengths[k]}):
            place(k + 1, [*left[:i], left[i] - lengths[k], *left[i + 1 :]])
        place(k + 1, [*left, room - lengths[k]])

    lengths = sorted(lengths, reverse=True)
    place(0, [])
    return best


def test_small_cases_need_no_sequence_more_than_they_must():
    rng = random.Random(9)
    for _ in range(60):
        lengths = [rng.randint(3, 18) for _ in range(rng.randint(5, 11))]
        assert len(packing.complete_bins(lengths, 20)) == least_sequences(lengths, 20)


def test_reopening_narrows_the_gap_of_large_groups():
    rng = random.Random(5)
    for lengths in ([max(1, min(2047, int(rng.lognormvariate(6.5, 0.7)))) for _ in range(6000)], [rng.randint(400, 1000) for _ in range(1500)]):
        first = packing.complete_bins(lengths)
        bins = packing.reopened([list(b) for b in first])
        assert sorted(n for b in bins for n in b) == sorted(lengths) and max(map(sum, bins)) <= 2048
        assert packing.lower_bound(lengths) <= len(bins) < len(packing.best_fit(lengths))
