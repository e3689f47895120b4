"""Links that heads of bands and groups miss are found: components equal those of all pairs."""

import random

import numpy as np
from fractions import Fraction

from treematch.llm import similar

SCHEMA = "doc_id long, text string"


def by_all_pairs(rows):
    found = [similar.shingles(t) for _, t in rows]
    root = list(range(len(rows)))

    def top(k):
        while root[k] != k:
            k = root[k]
        return k

    for a in range(len(rows)):
        for b in range(a):
            if similar.alike(found[a], found[b]):
                x, y = sorted((top(a), top(b)))
                root[y] = x
    return sorted({rows[top(k)][0] for k in range(len(rows))})


def family(rng, size, length=60):
    """Texts that each change one word of an earlier one: alike to that one alone, but many share bands."""
    out = [[f"w{rng.randrange(50_000)}" for _ in range(length)]]
    while len(out) < size:
        words, at = rng.choice(out), rng.randrange(length)
        out.append([*words[:at], f"x{rng.randrange(50_000)}", *words[at + 1 :]])
    return [" ".join(words) for words in out]


def test_components_equal_all_pairs(spark):
    rng = random.Random(11)
    texts = [t for _ in range(3) for t in family(rng, 150)]
    rng.shuffle(texts)
    rows = list(enumerate(texts))
    left = sorted(r["doc_id"] for r in similar.keep_first(spark.createDataFrame(rows, SCHEMA)).collect())
    assert left == by_all_pairs(rows)


def test_prefixes_meet():
    rng = np.random.default_rng(5)
    for _ in range(300):
        n = int(rng.integers(1, 60))
        a = np.unique(rng.integers(0, 1 << 60, n).astype(np.uint64))
        b = np.unique(np.concatenate([a[rng.random(len(a)) < 0.9], rng.integers(0, 1 << 60, 3).astype(np.uint64)]))
        common = np.sort(rng.permutation(a)[: len(a) // 3])
        if similar.alike(a, b):
            assert len(np.intersect1d(similar.prefix(a, common), similar.prefix(b, common)))
    assert len(similar.prefix(np.arange(10, dtype=np.uint64), np.zeros(0, np.uint64), Fraction(4, 5))) == 3
