"""Documents of one shape go through the matcher once; positions tell what lies in what where a level in between isn't scanned; small files of
many copies aren't broadcast; scales of the leaf-label method keep labels of leaves only."""

import pyarrow as pa
import pytest

from treematch.functions import measures
from treematch.operators import baselines, early, kernel
from treematch.operators.enumerate import enumerate_pattern
from treematch.plans import carriers
from treematch.plans import workloads as W
from treematch.plans.carriers import leaf_labels, stored
from treematch.plans.pattern import parse_path

SF = "/root/testdata/sf0.001"


def same(a, b):
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def order(doc, first, items):
    rows = [(doc, first, "order", 2, 2, 2 * items + 5), (doc, first + 1, "status", 3, 3, 4)]
    return rows + [(doc, first + 2 + k, "item", 3, 5 + 2 * k, 6 + 2 * k) for k in range(items)]


def batches(rows, step):
    kinds = (pa.int64(), pa.int64(), pa.string(), pa.int32(), pa.int64(), pa.int64())
    names = ["doc_id", "node_id", "label", "level", "left_pos", "right_pos"]
    return [pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows[a : a + step], strict=True), kinds, strict=True)], names) for a in range(0, len(rows), step)]


@pytest.mark.parametrize("step", (1, 3, 1000))
def test_a_shape_is_matched_once(monkeypatch, step):
    fed, whole = [], kernel.feed
    monkeypatch.setattr(kernel, "feed", lambda m, rows: (fed.append(len(rows)), whole(m, rows)))
    p = parse_path("//order[./status]/item")
    rows = [r for d in range(40) for r in order(d if d else None, 10 + d, 1 + d % 3)] + order(99, 7, 100)
    found = []
    m = kernel.Matcher(p, found.append, early=True)
    out = pa.Table.from_batches(list(kernel.answer_shapes(iter(batches(rows, step)), m, found, [(n.name, n.role) for n in p.returned]))).to_pylist()
    expected = [{"doc_id": r[0], "order": o[1], "status": o[1] + 1, "item": r[1]} for r in rows if r[2] == "item" for o in rows if o[2] == "order" and o[0] == r[0]]
    key = lambda t: (t["doc_id"] or 0, t["item"])
    assert sorted(out, key=key) == sorted(expected, key=key)
    assert sorted(fed) == [3, 4, 5, 102]  # 41 documents before


def test_groups_and_optional_nodes_by_shape(spark):
    for k in ("optional_item", "group_lists", "group_below_tested", "optional_group", "hidden_return"):
        carrier, p = W.OTHERS[k]
        nodes = stored(carrier, spark, SF)
        for part in (kernel.kernel_match(nodes, p), kernel.kernel_match(nodes, p, early=True)):
            assert same(part, enumerate_pattern(nodes, p)), k


def test_levels_that_are_not_scanned(spark):
    """u isn't scanned: the second t lies in it, though its level would put it into a."""
    rows = [(1, 1, 0, "r", 1, 14, 1, []), (1, 2, 1, "a", 2, 7, 2, [1]), (1, 3, 2, "t", 3, 6, 3, [1, 2]), (1, 4, 3, "c", 4, 5, 4, [1, 2, 3]),
            (1, 5, 1, "u", 8, 13, 2, [1]), (1, 6, 5, "t", 9, 12, 3, [1, 5]), (1, 7, 6, "c", 10, 11, 4, [1, 5, 6]),
            (2, 1, 0, "t", 1, 8, 1, []), (2, 2, 1, "c", 2, 3, 2, [1]), (2, 3, 1, "u", 4, 7, 2, [1]), (2, 4, 3, "d", 5, 6, 3, [1, 3])]
    nodes = spark.createDataFrame(rows, "doc_id long, node_id long, parent_id long, label string, left_pos long, right_pos long, level int, ancestors array<long>")
    for path in ("//a//t[./c]", "//t[./c/d]", "//t/c/d", "//t//c"):
        p = parse_path(path)
        assert same(early.early_emit(nodes, p, "joins"), enumerate_pattern(nodes, p, "joins")), path


def test_copies_are_not_broadcast(spark):
    carrier, p = W.NINE["t1"]
    nodes, plans, before = stored(carrier, spark, SF), [], spark.conf.get("spark.sql.autoBroadcastJoinThreshold", None)

    def method(copies, p):
        out = enumerate_pattern(copies, p)
        plans.append(out._jdf.queryExecution().executedPlan().toString())
        return out

    measures.scaled_counts(nodes, p, method, (1, 2))
    assert plans and not any("BroadcastExchange" in x for x in plans)
    assert spark.conf.get("spark.sql.autoBroadcastJoinThreshold", None) == before


def test_labels_of_leaves_only(spark, monkeypatch):
    carrier, p = W.NINE["a1"]
    expected = enumerate_pattern(stored(carrier, spark, SF), p)
    monkeypatch.setattr(carriers, "_STORED", {})
    nodes, labels = leaf_labels(carrier, spark, SF, p)
    assert set(nodes.columns) == {"doc_id", "node_id", "parent_id", "label", "level"}
    assert {r["label"] for r in labels[1].select("label").distinct().collect()} == {"item", "urgent"}
    assert same(baselines.leaf_label_join(nodes, p, labels), expected)
