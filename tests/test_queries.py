"""Registered queries against their SQL, plans, streams and sources."""

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__
from treematch import queries as registered
from treematch.model import encode
from treematch.operators.enumerate import enumerate_pattern
from treematch.operators.members import match_members
from treematch.plans.carriers import stored
from treematch.plans.pattern import parse_path
from treematch.sources import html, records, relational
from treematch.streaming import tags

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SAMPLE = [
    "tree_pages", "tree_orders", "tree_sites", "tree_sessions", "tree_texts", "tree_statistics_threads", "heap_nodes", "heap_pairs", "array_nodes", "json_nodes", "xml_nodes", "post_order",
    "region_predicates", "enum_b1", "enum_a1", "enum_a2", "enum_t1", "enum_x_repeated_label", "enum_x_wildcard", "enum_x_anchored", "members_x_nav", "hybrid_members_t1", "count_a1", "hub_count",
    "roles_b_items_grouped", "roles_a_both_optional", "or_and", "hidden_return", "sibling_step", "value_quality", "total_effects_same_label", "outermost_by_join", "match_many", "skip_index", "as_tree", "with_values",
    "bl_leaf_label_t1", "bl_outer_join_e", "bl_post_group", "bl_stream_single", "measure_path_matches_t1", "measure_members_t1", "stream_match_t1", "stream_session", "sql_match_pattern", "join_asof", "join_interval_bins", "agg_cube", "fn_label_path",
    "scale_enum_a2", "scale_leaf_label_t1", "enum_h_orders", "early_emit_h_items", "early_emit_joins_t1", "measure_memory_a1", "measure_memory_h_orders", "existence_only_off_a_leaf_only", "stack_encoding",
    "measure_role_outputs_a", "measure_complexity", "bl_two_phase_t2", "bl_leaf_label_a3", "stream_once", "stream_static_join", "stream_foreach_batch_json", "sink_csv", "udf_decode_label", "udaf_fingerprint", "agg_grouping_sets", "xml_records", "xml_nodes_strict",
]


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return c


def text(v):
    return "" if v is None else f"{float(v):.6g}" if isinstance(v, float) else str(v)


@pytest.mark.parametrize("name", SAMPLE)
def test_against_sql(spark, con, name):
    df = registered.queries()[name](spark, SF)
    want = con.sql(registered.oracle_sql()[name])
    assert sorted(df.columns) == sorted(want.columns)
    order = [want.columns.index(c) for c in df.columns]
    assert sorted(tuple(map(text, r)) for r in df.collect()) == sorted(tuple(text(r[k]) for k in order) for r in want.fetchall())


def test_entry(spark):
    assert __spark_entry__.entry(spark).count() == 6000
    q, sql = __spark_entry__.queries(), __spark_entry__.oracle_sql()
    assert set(sql) <= set(q) and len(q) > 200


def test_plans(spark):
    nodes = stored("pages", spark, SF)
    plan = match_members(nodes, parse_path("//p//b"))._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "CartesianProduct" not in plan and "In(label" in plan
    answer = enumerate_pattern(nodes, parse_path("//p//b"))._jdf.queryExecution().executedPlan().toString()
    assert "Aggregate" not in answer and "NestedLoop" not in answer  # each answer once, without a distinct
    assert "attrs" not in answer and "value" not in answer  # values aren't read


def test_html_policy():
    rows = html.parse("<!doctype html><div>x<p>a<b>c</p></i><br><!-- <p> --><script>if (a<b) '<p>'</script><ul><li/>")
    assert [(r[0], r[1], r[2], r[3], r[4], r[5]) for r in rows] == [(1, 0, "div", 1, 14, 1), (2, 1, "p", 2, 5, 2), (3, 2, "b", 3, 4, 3), (4, 1, "br", 6, 7, 2), (5, 1, "script", 8, 9, 2), (6, 1, "ul", 10, 13, 2), (7, 6, "li", 11, 12, 3)]
    assert html.parse(None) == html.parse("") == html.parse("no tags") == []
    assert html.parse("<a HREF='x' b=c>")[0][7] == {"href": "x", "b": "c"}


def test_sources_on_edges(spark):
    none = spark.createDataFrame([], "doc_id long, label string, level int, value string, s1 long")
    assert encode(none, ["s1"], 3).count() == 0
    empty_pages = spark.createDataFrame([(1, None), (2, "")], "page_id long, html string")
    assert html.html_nodes(empty_pages).count() == 0
    assert records.json_nodes(spark.createDataFrame([(1, "no json"), (2, '{"b": 1, "a": null}')], "i long, j string"), "i", "j").where("doc_id = 2").count() == 3
    ring = spark.createDataFrame([(1, 1, 2, "a"), (1, 2, 1, "a")], "doc_id long, node_id long, parent_id long, label string")
    with pytest.raises(ValueError):
        relational.from_parents(ring, 4)


def test_tables_can_be_dropped(spark, tmp_path):
    from treematch.functions import tables

    df = tables.materialize(spark.range(5).toDF("n"), "five")
    assert df.count() == 5
    for kind in ("json", "csv"):
        df.write.format(kind).save(str(tmp_path / kind))
        assert spark.read.format(kind).schema("n long").load(str(tmp_path / kind)).agg(F.sum("n")).first()[0] == 10
    root = tables.tables_dir(spark).removeprefix("file://")
    import os

    assert any(x.startswith("five-") for x in os.listdir(root))


def test_tags_in_any_order_and_truncated():
    p = parse_path("//a//b")
    events = [(1, "open", "a"), (2, "open", "b"), (3, "close", "b"), (4, "open", "b"), (5, "close", "b"), (6, "close", "a")]
    reader = tags.TagReader(p)
    for k in (3, 0, 5, 1, 1, 4, 2):
        reader.feed([events[k]])
    assert reader.taken() == [(1, 2), (1, 3)]
    cut = tags.TagReader(p)
    cut.feed(events[:4])
    cut.end()
    assert cut.taken() == [(1, 2), (1, 3)]


def test_stream_equals_batch_for_any_split(spark):
    p = parse_path("//article[./h1]/p")
    batch = {tuple(r) for r in enumerate_pattern(stored("pages", spark, SF), p).collect()}
    stream = tags.file_stream(html.tag_stream(spark.read.parquet(f"{SF}/pages.parquet")), 5)
    assert {tuple(r) for r in tags.replay(tags.stream_match(stream, p)).collect()} == batch
    assert spark.range(3).agg(F.sum("id")).first()[0] == 3
