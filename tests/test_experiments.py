"""Experiments and what they rest on: merges, bounded memory, large documents, scales, late tags, timers, sinks."""

import random
import uuid

import pytest
from pyspark.sql import functions as F

from treematch.functions import measures
from treematch.operators import baselines, early, kernel
from treematch.operators.enumerate import enumerate_pattern
from treematch.plans import workloads as W
from treematch.plans.carriers import stored
from treematch.plans.pattern import parse_path
from treematch.sources import records
from treematch.streaming import tags

SF = "/root/testdata/sf0.001"


def random_tree(rng, n):
    """(node_id, label, left, right, level) in pre-order."""
    rows, at = [], 0

    def grow(level):
        nonlocal at
        at += 1
        k = len(rows)
        rows.append([k + 1, rng.choice("abc"), at, 0, level])
        while len(rows) < n and rng.random() < 0.6:
            grow(level + 1)
        at += 1
        rows[k][3] = at

    grow(1)
    return [tuple(r) for r in rows]


def test_children_are_merged_without_a_sort():
    rng = random.Random(4)
    for _ in range(200):
        rows = random_tree(rng, 40)
        every = [kernel.Element(i, label, left, level, right) for i, label, left, right, level in rows]
        some = [e for e in every if rng.random() < 0.5]
        lists = [(e, [m for m in every if e.left < m.left < e.right and m.level == e.level + 1]) for e in some]
        got = [m.left for m in kernel.merged_children(lists)]
        assert got == sorted(m.left for _, ms in lists for m in ms)


def test_early_emission_forgets_what_it_gave():
    p = parse_path("//a//b[./c]").roles("a")
    out = []
    m = kernel.Matcher(p, out.append, early=True)
    n = 0
    for _ in range(50):
        start = n + 1
        for label in ("a", "b", "c"):
            n += 1
            m.open(kernel.Element(n, label, 10 * n, n - start + 1))
        for k in range(3):
            m.close(10 * n + 1 + k)
        assert not m.seen and len(m.seen_by) == 0
    m.finish()
    assert [r[0] for r in out] == list(range(1, 151, 3))


def test_large_documents_take_the_join_form(spark):
    hub = stored("hub", spark, SF)
    assert early.engine_for(hub) == "joins" and early.engine_for(stored("pages", spark, SF)) == "window"
    assert early.engine_for(stored("pages", spark, SF), limit=10) == "joins"
    plan = early.fragments(hub, W.HUB["h_orders"])._jdf.queryExecution().executedPlan().toString()
    assert "Window" not in plan and "hashpartitioning(doc_id#" in plan
    for part in plan.split("hashpartitioning(")[1:]:
        assert "," in part.split(", ", 1)[1] or "node_id" in part or "frag_id" in part  # never by the document alone
    small = early.fragments(stored("pages", spark, SF), W.NINE["t1"][1], "window").select("doc_id", "node_id", "frag_id")
    large = early.fragments(stored("pages", spark, SF), W.NINE["t1"][1], "joins").select("doc_id", "node_id", "frag_id")
    assert small.exceptAll(large).isEmpty() and large.exceptAll(small).isEmpty()


def test_peaks_stay_flat_where_fragments_do(spark):
    peaks = {}
    for sf in (SF, "/root/testdata/sf0.01"):
        hub = stored("hub", spark, sf)
        peaks[sf] = {k: tuple(measures.memory(hub, p, "joins").first()) for k, p in W.HUB.items()}
    a, b = peaks.values()
    assert b["h_path"][1] < 3 * a["h_path"][1] and b["h_path"][0] > 8 * a["h_path"][0]
    assert b["h_items"][1] > 8 * a["h_items"][1]  # the hub is the top branch: nothing can go before it closes


def test_scaled_counts(spark):
    carrier, p = W.NINE["a2"]
    nodes = stored(carrier, spark, SF)
    one = enumerate_pattern(nodes, p).count()
    for method in (enumerate_pattern, baselines.holistic_two_phase):
        assert {r["scale"]: r["tuples"] for r in measures.scaled_counts(nodes, p, method, (1, 3)).collect()} == {1: one, 3: 3 * one}
    assert enumerate_pattern(measures.replicate(nodes, 2), p).count() == 2 * one


def test_late_and_repeated_rows(spark):
    rows = [(1, "2024-01-01 00:00:00"), (1, "2024-01-01 01:00:00"), (2, "2024-01-10 00:00:00"), (4, "2024-01-10 00:00:01"), (3, "2024-01-02 00:00:00")]  # the watermark is a batch behind
    path = f"{tags.shared_dir(spark)}/late-{uuid.uuid4().hex}"
    for k, r in enumerate(rows):  # a batch each, in this order
        spark.createDataFrame([r], "seq long, ts string").select("seq", F.col("ts").cast("timestamp").alias("ts")).coalesce(1).write.parquet(f"{path}/{k}")
    stream = spark.readStream.schema("seq long, ts timestamp").option("maxFilesPerTrigger", 1).parquet(f"{path}/*")
    got = sorted(r["seq"] for r in tags.replay(tags.once(stream, "2 days")).collect())
    assert got == [1, 2, 4]  # 1 repeats; 3 is eight days behind


def test_silent_documents_are_closed_by_a_timer(spark):
    rows = [(1, k + 1, kind, label) for k, (kind, label) in enumerate([("open", "a"), ("open", "b"), ("close", "b")])]  # a stays open
    stream = tags.file_stream(spark.createDataFrame(rows, tags.TAGS), 1)
    before = spark.conf.get(tags._PROVIDER)
    spark.conf.set(tags._PROVIDER, tags._ROCKS)
    name = f"timer_{uuid.uuid4().hex}"
    query = tags.stream_match(stream, parse_path("//a/b"), timeout_ms=500).writeStream.format("memory").queryName(name).outputMode("append").trigger(processingTime="300 milliseconds").start()
    try:
        for _ in range(60):
            query.awaitTermination(1)
            if spark.table(name).count():
                break
        assert [(r["a"], r["b"]) for r in spark.table(name).collect()] == [(1, 2)]
    finally:
        query.stop()
        spark.conf.set(tags._PROVIDER, before)


def test_strict_xml(spark):
    good = spark.createDataFrame([(1, "<a><b/></a>")], "id long, x string")
    assert [r["label"] for r in records.xml_nodes(good, "id", "x", strict=True).orderBy("node_id").collect()] == ["a", "b"]
    with pytest.raises(Exception, match="not well formed"):
        records.xml_nodes(spark.createDataFrame([(1, "<a><b></a>")], "id long, x string"), "id", "x", strict=True).collect()


def test_too_many_labels_are_an_error(spark, monkeypatch):
    monkeypatch.setattr(baselines, "MOST_PAIRS", 3)
    with pytest.raises(ValueError, match="schema"):
        baselines.alphabets(stored("pages", spark, SF))


def test_moved_candidates(spark):
    from treematch.sources import html

    p = parse_path("//p//p//b").roles("b")
    rows = baselines.stream_single_return(html.tag_stream(spark.read.parquet(f"{SF}/pages.parquet")), p, moved=True).collect()
    assert all(r["moved"] >= r["found"] for r in rows) and sum(r["moved"] for r in rows) > sum(r["found"] for r in rows)
