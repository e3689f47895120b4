"""Early emission on large documents: many fragments a matcher, fragments too large for a task, few record batches."""

import pyarrow as pa

from treematch.operators import early, kernel
from treematch.operators.enumerate import enumerate_pattern
from treematch.plans import workloads as W
from treematch.plans.carriers import stored

SF = "/root/testdata/sf0.001"


def test_answers_come_in_large_batches():
    batches = list(kernel.answer_batches(((d, [(d, 1)]) for d in range(25_000)), [("a", "return"), ("b", "return")]))
    assert [b.num_rows for b in batches] == [10_000, 10_000, 5_000] and batches[0].schema.field("a").type == pa.int64()


def same(a, b):
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def test_large_documents_are_dealt_out(spark, monkeypatch):
    monkeypatch.setattr(early, "SHARE", 500)
    hub = stored("hub", spark, SF)
    for p in W.HUB.values():
        assert same(early.early_emit(hub, p), enumerate_pattern(hub, p, "joins"))


def test_fragments_too_large_for_a_task(spark):
    hub, p = stored("hub", spark, SF), W.HUB["h_items"]
    out = early.early_emit(hub, p, large=1000)
    assert "MapInArrow" in out._jdf.queryExecution().executedPlan().toString() and same(out, enumerate_pattern(hub, p, "joins"))
    pages, p = stored("pages", spark, SF), W.NINE["t1"][1]
    assert same(early.early_emit(pages, p, "joins", large=20), enumerate_pattern(pages, p))


def test_one_parent_of_all_fragments(spark, monkeypatch):
    """Orders have one parent: each goes through a matcher by itself, with the elements above it."""
    monkeypatch.setattr(early, "SHARE", 500)
    hub, dealt = stored("hub", spark, SF), []
    whole = type(hub).mapInArrow
    monkeypatch.setattr(type(hub), "mapInArrow", lambda self, *a, **k: (dealt.append(self), whole(self, *a, **k))[1])
    for name in ("h_orders", "h_path"):
        out = early.early_emit(hub, W.HUB[name])
        assert same(out, enumerate_pattern(hub, W.HUB[name], "joins"))
        df = dealt.pop()
        assert df.groupBy(*df.columns[:2]).count().agg({"count": "max"}).first()[0] < 20, name


def test_nodes_above_need_no_join(spark, monkeypatch):
    """In documents with positions, nodes that may stand above fragments aren't joined, and come once, also those within fragments."""
    dealt = []
    whole = type(spark.range(1)).mapInArrow
    monkeypatch.setattr(type(spark.range(1)), "mapInArrow", lambda self, *a, **k: (dealt.append(self), whole(self, *a, **k))[1])
    orders, p = stored("orders", spark, SF), W.NINE["b1"][1]
    assert same(early.early_emit(orders, p, "joins"), enumerate_pattern(orders, p))
    plan = dealt.pop()._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Join ") == 1 and "Generate" not in plan
    pages = stored("pages", spark, SF)
    for name in ("x_repeated_label", "x_bold", "x_nested", "x_wildcard"):
        assert same(early.early_emit(pages, W.MORE[name][1], "joins"), enumerate_pattern(pages, W.MORE[name][1])), name
        assert dealt.pop().groupBy("doc_id", "node_id").count().where("count > 1").isEmpty()
