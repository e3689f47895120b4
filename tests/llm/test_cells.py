"""Counts by cell only drop pairs that aren't alike, before sets are made; the stages before near duplicates write no texts beside their output."""

import os

import numpy as np
import pytest

from treematch.llm import common, content_sort, similar


def held(spark):
    root = f"{common.shared_dir(spark)}/tables".removeprefix("file://")
    return set(os.listdir(root)) if os.path.isdir(root) else set()


@pytest.mark.parametrize("n", [1, 30, 900, 90_000])
def test_cells_never_drop_what_is_alike(n):
    rng = np.random.default_rng(n)
    base = np.unique(rng.integers(0, 1 << 63, n, dtype=np.uint64) * np.uint64(2))
    for share in (0.0, 0.3, 0.8, 0.88, 0.9, 1.0):
        keep = base[: round(len(base) * share)]
        other = np.unique(np.concatenate([keep, rng.integers(0, 1 << 63, len(base) - len(keep), dtype=np.uint64) * np.uint64(2) + np.uint64(1)]))
        may = similar.may_be_alike(similar.cells(base), similar.cells(other), len(base), len(other))
        assert may or not similar.alike(base, other)
        assert not may or share > 0.3 or n > 1000  # large texts fill all cells alike
    none = np.zeros(0, np.uint64)
    assert similar.may_be_alike(similar.cells(none), similar.cells(none), 0, 0)


def test_sets_are_made_for_pairs_that_can_be_alike(spark, monkeypatch):
    text = lambda a, b: " ".join(f"w{k}" for k in range(a, b))
    rare = " only these two texts have this one"
    rows = [(1, text(0, 300) + rare), (2, text(1000, 1300) + rare), (3, text(2000, 2300)), (4, text(2000, 2280))]
    asked, sets = [], similar._sets
    monkeypatch.setattr(similar, "_sets", lambda docs, nodes, shingle: asked.append(nodes.count()) or sets(docs, nodes, shingle))
    monkeypatch.setattr(similar, "prefix", lambda found, common, least: found)  # all shingles, so that 1 and 2 meet
    assert {r["doc_id"] for r in similar.keep_first(spark.createDataFrame(rows, "doc_id long, text string")).collect()} == {1, 2, 3}
    assert asked[-1] == 0


def test_exact_duplicates_write_no_texts(spark):
    rows = [(k, f"Text {k % 400}", "x") for k in range(1000)] + [(k, "Often", "x") for k in range(1000, 1400)] + [(None, None, None), (7, "", "y")]
    docs, before = spark.createDataFrame(rows, "doc_id long, text string, source string"), held(spark)
    out = sorted((r["doc_id"] is None, r["doc_id"], r["text"]) for r in content_sort.drop_duplicates(docs).collect())
    best = {}
    for k, t, _ in rows:
        key = (t or "").lower()
        best[key] = max(best.get(key, -1), -1 if k is None else k)
    assert [(x[1], (x[2] or "").lower()) for x in out] == sorted((v, k) for k, v in best.items())
    assert {x.rsplit("-", 1)[0] for x in held(spark) - before} == {"content-counts"}
