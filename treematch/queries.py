"""Registered queries and their SQL. Every query reads its tables through Spark and covers all rows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from treematch.functions import measures, python_udfs, sql_surface
from treematch.functions.tables import shared_dir
from treematch.model import is_ancestor, is_parent, post_order, tree_statistics
from treematch.operators import baselines, early, effects, kernel, layout
from treematch.operators.enumerate import count_matches, enumerate_pattern
from treematch.operators.members import match_members, step_child, step_descendant
from treematch.plans import workloads as W
from treematch.plans.carriers import CARRIERS, HEAP_SQL, HUB_SQL, PAGES_SQL, THREADS_SQL, leaf_labels, stored, stored_labels
from treematch.plans.pattern import Pattern, from_clauses, parse_path
from treematch.plans.sql_text import answer_sql, members_sql, prefix_members_sql
from treematch.sources import html, records, relational
from treematch.streaming import tags

Query = Callable[[SparkSession, str], DataFrame]
_Q: dict[str, Query] = {}
_SQL: dict[str, str] = {}


def _add(name: str, query: Query, sql: str | None = None) -> None:
    if name in _Q:
        raise ValueError(f"{name} is taken")
    _Q[name] = query
    if sql:
        _SQL[name] = sql


def _read(name: str) -> Query:
    return lambda spark, sf: spark.read.parquet(f"{sf}/{name}.parquet")


def _on(carrier: str, f: Callable[..., DataFrame], *args, **options) -> Query:
    return lambda spark, sf: f(stored(carrier, spark, sf), *args, **options)


def _answers(name: str, carrier: str, p: Pattern, f=enumerate_pattern, ordered: bool = False, **options) -> None:
    _add(name, _on(carrier, f, p, **({"ordered": True} if ordered else {}), **options), answer_sql(p, CARRIERS[carrier].sql, ordered))


_TABLE = ("doc_id", "node_id", "parent_id", "label", "level", "size")


def _table(nodes: DataFrame) -> DataFrame:
    size = ((F.col("right_pos") - F.col("left_pos") + 1) / 2).cast("long")
    return nodes.select("doc_id", "node_id", "parent_id", "label", F.col("level").cast("long"), size.alias("size"))


_AS_TABLE = "SELECT doc_id, node_id, parent_id, label, CAST(level AS BIGINT) AS level, CAST(size AS BIGINT) AS size FROM nodes"
_POSITIONS = "p AS (SELECT *, 2 * node_id - level AS left_pos, 2 * node_id - level + 2 * size - 1 AS right_pos FROM nodes)"


def _trees() -> None:
    for name, c in CARRIERS.items():
        if name == "hub":  # ids and ancestors only
            continue
        _add(f"tree_{name}", lambda s, d, c=c: _table(c.build(s, d)), f"{c.sql} {_AS_TABLE}")
        _add(f"tree_statistics_{name}", _on(name, tree_statistics), f"{c.sql} SELECT count(DISTINCT doc_id) AS n_docs, count(*) AS n_nodes, count(DISTINCT label) AS n_labels, CAST(max(level) AS BIGINT) AS max_depth, round(avg(level), 6) AS avg_depth FROM nodes")
    _add("heap_nodes", lambda s, d: relational.heap_nodes(_read("part")(s, d)).select("node_id", F.size("ancestors").cast("long").alias("depth"), F.concat_ws(".", F.transform("ancestors", lambda x: x.cast("string"))).alias("path")),
         f"{HEAP_SQL} SELECT f.node_id, count(c.above) AS depth, coalesce(string_agg(CAST(c.above AS VARCHAR), '.' ORDER BY far DESC), '') AS path FROM flat f LEFT JOIN closure c USING (node_id) GROUP BY f.node_id")
    heap = parse_path("//LARGE//SMALL")
    _add("heap_pairs", lambda s, d: enumerate_pattern(relational.heap_nodes(_read("part")(s, d)), heap, "joins"),
         f"{HEAP_SQL} SELECT CAST(0 AS BIGINT) AS doc_id, c.above AS \"LARGE\", c.node_id AS \"SMALL\" FROM closure c JOIN flat a ON a.node_id = c.above JOIN flat b ON b.node_id = c.node_id WHERE a.label = 'LARGE' AND b.label = 'SMALL'")
    _add("array_nodes", lambda s, d: records.array_nodes(_read("embeddings")(s, d), "vec_id", "embedding").select("doc_id", "node_id", "parent_id", "label", "left_pos", "right_pos"),
         "SELECT vec_id AS doc_id, CAST(1 AS BIGINT) AS node_id, CAST(0 AS BIGINT) AS parent_id, 'vec' AS label, CAST(1 AS BIGINT) AS left_pos, CAST(2 * len(embedding) + 2 AS BIGINT) AS right_pos FROM embeddings UNION ALL SELECT vec_id, k + 1, 1, 'dim', 2 * k, 2 * k + 1 FROM (SELECT vec_id, unnest(range(1, len(embedding) + 1)) AS k FROM embeddings)")
    _add("json_nodes", lambda s, d: records.json_nodes(_read("events")(s, d), "event_id", "props").select("doc_id", "node_id", "label", "value"),
         "SELECT event_id AS doc_id, CAST(1 AS BIGINT) AS node_id, 'record' AS label, CAST(NULL AS VARCHAR) AS value FROM events UNION ALL SELECT event_id, 2, 'k', json_extract_string(props, '$.k') FROM events")
    to_xml = lambda s, d: records.xml_nodes(_read("conversations")(s, d).groupBy("conv_id").agg(F.concat(F.lit("<thread>"), F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("turn", "role"))), lambda t: F.concat(F.lit("<"), t["role"], F.lit("/>"))), ""), F.lit("</thread>")).alias("x")), "conv_id", "x")
    _add("xml_nodes", lambda s, d: to_xml(s, d).select("doc_id", "node_id", "parent_id", "label"),
         "SELECT DISTINCT conv_id AS doc_id, CAST(1 AS BIGINT) AS node_id, CAST(0 AS BIGINT) AS parent_id, 'thread' AS label FROM conversations UNION ALL SELECT conv_id, turn + 2, 1, role FROM conversations")
    _add("post_order", _on("pages", post_order), f"{PAGES_SQL}, {_POSITIONS} SELECT doc_id, node_id, label, row_number() OVER (PARTITION BY doc_id ORDER BY right_pos) AS post_rank FROM p")

    def predicates(nodes: DataFrame) -> DataFrame:
        a, b = nodes.where("label = 'p'").alias("a"), nodes.where("label = 'b'").alias("b")
        pairs = a.join(b, (F.col("a.doc_id") == F.col("b.doc_id")) & is_ancestor("a", "b"))
        return pairs.select(F.col("a.doc_id").alias("doc_id"), F.col("a.node_id").alias("above"), F.col("b.node_id").alias("below"), is_parent("a", "b").cast("int").alias("is_parent"))

    _add("region_predicates", _on("pages", predicates), f"{PAGES_SQL} SELECT a.doc_id, a.node_id AS above, b.node_id AS below, CAST(b.parent_id = a.node_id AS INTEGER) AS is_parent FROM nodes a JOIN nodes b ON a.doc_id = b.doc_id AND b.node_id > a.node_id AND b.node_id < a.node_id + a.size WHERE a.label = 'p' AND b.label = 'b'")
    _add("fragments", _on("pages", lambda n: early.fragments(n, W.MORE["x_nested"][1]).groupBy("doc_id", "frag_id").agg(F.count(F.lit(1)).alias("n"))))


def _matching() -> None:
    for k, (carrier, p) in W.NINE.items():
        sql = CARRIERS[carrier].sql
        _answers(f"enum_{k}", carrier, p, ordered=True)
        _answers(f"enum_joins_{k}", carrier, p, engine="joins")
        _add(f"members_{k}", _on(carrier, match_members, p), members_sql(p, sql))
        _add(f"hybrid_members_{k}", _on(carrier, match_members, p, prefix=True), prefix_members_sql(p, sql))
        _answers(f"kernel_{k}", carrier, p, kernel.kernel_match)
        _answers(f"early_emit_{k}", carrier, p, early.early_emit)
        _add(f"count_{k}", _on(carrier, lambda n, p=p: count_matches(n, p).select("doc_id", F.col("n").cast("long").alias("n"))), f"SELECT doc_id, count(*) AS n FROM ({answer_sql(p, sql)}) GROUP BY doc_id")
    for k, (carrier, p) in W.MORE.items():
        _answers(f"enum_{k}", carrier, p, ordered=True)
        _add(f"members_{k}", _on(carrier, match_members, p, engine="joins"), members_sql(p, CARRIERS[carrier].sql))
    for prefix, group in (("roles_", W.ROLES), ("dup_", W.DUPLICATES), ("", W.OTHERS)):
        for k, (carrier, p) in group.items():
            _answers(f"{prefix}{k}", carrier, p, ordered=True)
            if prefix:
                _answers(f"kernel_{prefix}{k}", carrier, p, kernel.kernel_match)
    _answers("early_emit_blocking", "pages", W.OTHERS["return_ends"][1], lambda n, p: early.order_output(early.early_emit(n, p)))
    for k in ("a2", "a1"):
        _answers(f"hub_decompose_{k}", "sites", W.NINE[k][1], early.hub_join)
    hub = parse_path("/site/orders[./order/item]//urgent")
    _add("hub_count", lambda s, d: early.hub_count(relational.site_hub(s, d), hub).select("doc_id", F.col("n").cast("long").alias("n")),
         "SELECT CAST(0 AS BIGINT) AS doc_id, CAST((SELECT count(*) FROM lineitem WHERE l_orderkey IN (SELECT o_orderkey FROM orders)) * (SELECT count(*) FROM orders WHERE o_orderpriority = '1-URGENT') AS BIGINT) AS n")
    core = W.OTHERS["return_middle"][1].return_core()
    _answers("return_core", "pages", core)
    clauses = from_clauses("//article", where=("./h1",), return_=(".//b",))
    _answers("from_clauses", "pages", clauses)
    _answers("wildcard_child", "pages", parse_path("//ul/*/a"))
    many = {k: W.MORE[k][1] for k in ("x_list", "x_nested", "x_bold")}
    _add("match_many", _on("pages", layout.match_many, many), " UNION ALL ".join(
        f"SELECT '{k}' AS pattern, doc_id, {" || '|' || ".join(f'CAST("{n.name}" AS VARCHAR)' for n in p.returned)} AS answer FROM ({answer_sql(p, PAGES_SQL)})" for k, p in many.items()))
    rare = W.MORE["x_bold"][1]
    _answers("skip_index", "pages", rare, lambda n, p: enumerate_pattern(layout.prune_scan(n, p), p))

    def stored(nodes: DataFrame, p: Pattern) -> DataFrame:
        import uuid

        path = f"{shared_dir(nodes.sparkSession)}/tables/nodes-{uuid.uuid4().hex}"
        layout.write_nodes(nodes, path)
        return enumerate_pattern(layout.read_nodes(nodes.sparkSession, path), p)

    _answers("write_read_roundtrip", "pages", W.MORE["x_list"][1], stored)
    statuses = parse_path("//order/status")
    _add("with_values", _on("orders", lambda n: layout.with_values(enumerate_pattern(n, statuses), n, "status")),
         f"{CARRIERS['orders'].sql} SELECT a.doc_id, a.\"order\", a.status, n.value AS status_value FROM ({answer_sql(statuses, '')}) a JOIN nodes n ON n.doc_id = a.doc_id AND n.node_id = a.status")
    lists = parse_path("//ul//a")
    _add("as_tree", _on("pages", lambda n: layout.as_tree(enumerate_pattern(n, lists), "ul", "a").select("doc_id", F.to_json("tree").alias("tree"))),
         f"SELECT doc_id, '{{\"id\":' || ul || ',\"children\":[' || string_agg(CAST(a AS VARCHAR), ',' ORDER BY a) || ']}}' AS tree FROM ({answer_sql(lists, PAGES_SQL)}) GROUP BY doc_id, ul")


def _steps() -> None:
    p_b = lambda n: (n.where("label = 'p'"), n.where("label = 'b'"))
    inside = "b.doc_id = a.doc_id AND b.node_id > a.node_id AND b.node_id < a.node_id + a.size"
    _add("point_child", _on("pages", lambda n: effects.point_child(*p_b(n))), f"{PAGES_SQL} SELECT a.doc_id, a.node_id AS e, b.node_id AS m FROM nodes a JOIN nodes b ON a.doc_id = b.doc_id AND b.parent_id = a.node_id WHERE a.label = 'p' AND b.label = 'b'")
    _add("point_descendant", _on("pages", lambda n: effects.point_descendant(*p_b(n))), f"{PAGES_SQL} SELECT a.doc_id, a.node_id AS e, b.node_id AS m FROM nodes a JOIN nodes b ON {inside} WHERE a.label = 'p' AND b.label = 'b'")
    _add("total_effects_child", _on("pages", lambda n: effects.total_effects(*p_b(n), "child").select("doc_id", "node_id")), f"{PAGES_SQL} SELECT DISTINCT b.doc_id, b.node_id FROM nodes a JOIN nodes b ON a.doc_id = b.doc_id AND b.parent_id = a.node_id WHERE a.label = 'p' AND b.label = 'b'")
    _add("total_effects_desc", _on("pages", lambda n: effects.total_effects(n.where("label = 'b'"), n.where("label = 'p'"), "descendant").select("doc_id", "node_id")), f"{PAGES_SQL} SELECT DISTINCT b.doc_id, b.node_id FROM nodes a JOIN nodes b ON {inside} WHERE a.label = 'b' AND b.label = 'p'")
    _add("total_effects_same_label", _on("pages", lambda n: effects.total_effects(n.where("label = 'p'"), n.where("label = 'p'"), "descendant").select("doc_id", "node_id")), f"{PAGES_SQL} SELECT DISTINCT b.doc_id, b.node_id FROM nodes a JOIN nodes b ON {inside} WHERE a.label = 'p' AND b.label = 'p'")
    _add("bl_sorted_effects", _on("pages", lambda n: effects.total_effects_sorted(*p_b(n))), _SQL["total_effects_child"])
    outer = f"{PAGES_SQL} SELECT b.doc_id, b.node_id FROM nodes b WHERE b.label = 'p' AND NOT EXISTS (SELECT 1 FROM nodes a WHERE a.label = 'p' AND {inside})"
    _add("outermost", _on("pages", lambda n: effects.outermost(n.where("label = 'p'")).select("doc_id", "node_id")), outer)
    _add("outermost_by_join", _on("pages", lambda n: effects.outermost_by_join(n.where("label = 'p'")).select("doc_id", "node_id")), outer)
    _add("step_descendant", _on("pages", lambda n: step_descendant(n, F.col("label") == "b", "held").select("doc_id", "node_id", F.col("held").cast("int").alias("held"))), f"{PAGES_SQL} SELECT a.doc_id, a.node_id, CAST(EXISTS (SELECT 1 FROM nodes b WHERE b.label = 'b' AND {inside}) AS INTEGER) AS held FROM nodes a")
    _add("step_child", _on("pages", lambda n: step_child(n, {"held": F.col("label") == "b"}).select("doc_id", "node_id", F.col("held").cast("int").alias("held"))), f"{PAGES_SQL} SELECT a.doc_id, a.node_id, CAST(EXISTS (SELECT 1 FROM nodes b WHERE b.label = 'b' AND b.doc_id = a.doc_id AND b.parent_id = a.node_id) AS INTEGER) AS held FROM nodes a")


def _leaf_label(carrier: str, p: Pattern) -> Query:
    return lambda spark, sf: baselines.leaf_label_join(stored(carrier, spark, sf), p, stored_labels(carrier, spark, sf))


def _baselines() -> None:
    for k, (carrier, p) in W.NINE.items():
        for name, f in (("path_join", baselines.path_join), ("two_phase", baselines.holistic_two_phase), ("edge_joins", baselines.edge_joins)):
            _answers(f"bl_{name}_{k}", carrier, p, f)
        _add(f"bl_leaf_label_{k}", _leaf_label(carrier, p), answer_sql(p, CARRIERS[carrier].sql))
        if k in ("b1", "a2", "t1"):
            _answers(f"bl_navigate_{k}", carrier, p, baselines.navigate)
    for k in ("x_nested", "x_list", "x_replies"):
        _answers(f"bl_path_stack_{k}", *W.MORE[k], baselines.path_stack)
    _answers("bl_post_distinct", *W.ROLES["a_leaf_only"], baselines.post_process)
    _answers("bl_post_sort", *W.DUPLICATES["page_child"], baselines.post_process)
    _answers("bl_post_group", *W.ROLES["b_items_grouped"], baselines.post_process)
    _answers("bl_outer_join_d", *W.ROLES["a_branch_optional"], baselines.outer_join_optional)
    _answers("bl_outer_join_e", *W.ROLES["a_both_optional"], baselines.outer_join_optional)
    single = W.NINE["t1"][1].roles("br")
    _add("measure_stream_moved", lambda s, d: baselines.stream_single_return(html.tag_stream(_read("pages")(s, d)), single, moved=True))
    _add("bl_stream_single", lambda s, d: baselines.stream_single_return(html.tag_stream(_read("pages")(s, d)), single), answer_sql(single, PAGES_SQL))


def memory_sql(p: Pattern, sql: str) -> str:
    """Members of the largest document, and those at or below the top branch node of the largest fragment."""
    top = p.top_branch()
    below = ", ".join(f"'{n.name}'" for n in top.walk())
    none = "WITH none AS (SELECT 1)"  # nodes are there already
    return f"""{sql}, held AS (SELECT DISTINCT doc_id, node_id, q FROM ({prefix_members_sql(p, none)})),
        tops AS (SELECT n.* FROM nodes n JOIN (SELECT DISTINCT doc_id, node_id FROM ({prefix_members_sql(early._spine_pattern(p), none)}) WHERE q = '{top.name}') c ON c.doc_id = n.doc_id AND c.node_id = n.node_id),
        outer_ AS (SELECT a.* FROM tops a WHERE NOT EXISTS (SELECT 1 FROM tops b WHERE b.doc_id = a.doc_id AND a.node_id > b.node_id AND a.node_id < b.node_id + b.size)),
        inside AS (SELECT o.doc_id, o.node_id AS frag, count(*) AS n FROM held h ASOF JOIN outer_ o ON o.doc_id = h.doc_id AND h.node_id >= o.node_id WHERE h.q IN ({below}) AND h.node_id < o.node_id + o.size GROUP BY ALL)
        SELECT (SELECT coalesce(max(n), 0) FROM (SELECT count(*) AS n FROM held GROUP BY doc_id)) AS peak_off, (SELECT coalesce(max(n), 0) FROM inside) AS peak_on"""


def _scaled(carrier: str, p: Pattern, f) -> Query:
    """Labels of the leaves are stored before, as for the method's other queries; it reads nothing else."""

    def by_labels(spark: SparkSession, sf: str) -> DataFrame:
        nodes, labels = leaf_labels(carrier, spark, sf, p)
        return measures.scaled_counts(nodes, p, f, stored=labels)

    return by_labels if f is baselines.leaf_label_join else lambda spark, sf: measures.scaled_counts(stored(carrier, spark, sf), p, f)


def _experiments() -> None:
    """Replicated documents, one document as large as the tables, existence-only on and off, output growth."""
    methods = {"enum": enumerate_pattern, "two_phase": baselines.holistic_two_phase, "leaf_label": baselines.leaf_label_join}
    for k in ("a1", "a2", "a3", "t1"):
        carrier, p = W.NINE[k]
        for name, f in methods.items():
            _add(f"scale_{name}_{k}", _scaled(carrier, p, f), f"SELECT CAST(s AS BIGINT) AS scale, s * n AS tuples FROM (SELECT count(*) AS n FROM ({answer_sql(p, CARRIERS[carrier].sql)})), (SELECT unnest(range(1, 6)) AS s) WHERE n > 0")
    for k, p in W.HUB.items():
        _answers(f"enum_{k}", "hub", p, engine="auto")
        _answers(f"early_emit_{k}", "hub", p, early.early_emit)
        _add(f"measure_memory_{k}", _on("hub", measures.memory, p, "joins"), memory_sql(p, HUB_SQL))
    for k, (carrier, p) in W.NINE.items():
        _answers(f"early_emit_joins_{k}", carrier, p, early.early_emit, engine="joins")
    for k in ("b_branch_tested", "b_items_tested", "a_branch_tested", "a_leaf_only"):
        carrier, p = W.ROLES[k]
        _answers(f"existence_only_off_{k}", carrier, p, kernel.kernel_match, collapse=False)
        both = lambda n, p=p: kernel.kernel_counters(n, p).select("doc_id", *(F.col(c).alias(f"{c}_on") for c in ("pushed", "stacks", "edges", "peak"))).join(kernel.kernel_counters(n, p, collapse=False).select("doc_id", *(F.col(c).alias(f"{c}_off") for c in ("pushed", "stacks", "edges", "peak"))), "doc_id")
        _add(f"measure_existence_only_{k}", _on(carrier, lambda n, f=both: f(n).agg(*(F.sum(f"{c}_{w}").alias(f"{c}_{w}") for c in ("pushed", "stacks", "edges", "peak") for w in ("on", "off")))))
    _add("stack_encoding", _on("pages", kernel.stack_encoding, "p"), f"""{PAGES_SQL}, mine AS (SELECT doc_id, node_id, size FROM nodes WHERE label = 'p'),
        near AS (SELECT a.doc_id, a.node_id, max(b.node_id) AS up FROM mine a LEFT JOIN mine b ON a.doc_id = b.doc_id AND a.node_id > b.node_id AND a.node_id < b.node_id + b.size GROUP BY ALL),
        kids AS (SELECT doc_id, up, count(*) AS n FROM near WHERE up IS NOT NULL GROUP BY ALL),
        chain AS (SELECT n.doc_id, n.node_id, n.node_id AS outermost FROM near n LEFT JOIN kids k ON k.doc_id = n.doc_id AND k.up = n.up WHERE n.up IS NULL OR k.n > 1
          UNION ALL SELECT n.doc_id, n.node_id, c.outermost FROM chain c JOIN near n ON n.doc_id = c.doc_id AND n.up = c.node_id JOIN kids k ON k.doc_id = n.doc_id AND k.up = n.up WHERE k.n = 1)
        SELECT doc_id, node_id, outermost, count(*) OVER (PARTITION BY doc_id, outermost) AS height FROM chain""")
    for group, keys in (("b", ("b_all", "b_branch_tested", "b_items_tested")), ("a", ("a_all", "a_branch_tested", "a_leaf_only", "a_branch_optional", "a_both_optional"))):
        carrier = W.ROLES[keys[0]][0]
        counts = " UNION ALL ".join(f"SELECT '{k}' AS name, (SELECT count(*) FROM ({answer_sql(W.ROLES[k][1], CARRIERS[carrier].sql)})) AS tuples" for k in keys)
        _add(f"measure_role_outputs_{group}", _on(carrier, measures.role_outputs, {k: W.ROLES[k][1] for k in keys}), counts)


def _measures() -> None:
    for k, (carrier, p) in W.NINE.items():
        sql = CARRIERS[carrier].sql
        labels = ", ".join(f"'{x}'" for x in sorted(p.labels))
        leaves = ", ".join(f"'{x}'" for x in sorted({path[-1].label for path in p.paths()}))
        _add(f"measure_scan_elements_{k}", _on(carrier, measures.scan_elements, p), f"{sql} SELECT count(*) AS all_labels, count(*) FILTER (label IN ({leaves})) AS leaf_labels FROM nodes WHERE label IN ({labels})")
        plain, held = members_sql(p, sql), prefix_members_sql(p, sql)
        _add(f"measure_members_{k}", _on(carrier, measures.member_counts, p), f"SELECT q, a.n AS members, coalesce(b.n, 0) AS with_prefix FROM (SELECT q, count(*) AS n FROM ({plain}) GROUP BY q) a LEFT JOIN (SELECT q, count(*) AS n FROM ({held}) GROUP BY q) b USING (q)")
        _add(f"measure_selectivity_{k}", _on(carrier, measures.selectivity, p), f"SELECT scanned, members, round(members / greatest(scanned, 1), 6) AS share FROM (SELECT (SELECT count(*) FROM ({sql} SELECT * FROM nodes WHERE label IN ({labels}))) AS scanned, (SELECT count(*) FROM ({held})) AS members)")
        _add(f"measure_match_counts_{k}", _on(carrier, measures.match_counts, p), f"SELECT count(*) AS full_matches, count(*) AS tuples FROM ({answer_sql(p, sql)})")
        parts = []
        relaxed = p.relaxed()
        for i, path in enumerate(p.paths()):
            names = [n.name for n in path]
            quoted = ", ".join(f'"{n}"' for n in names)
            one = baselines._single_path(p, path)
            # The two-phase listings: the exact path over nodes that are prefix members of the relaxed pattern.
            where = " AND ".join(f"(doc_id, \"{n}\") IN (SELECT doc_id, node_id FROM held WHERE q = '{n}')" for n in names)
            parts.append(f"SELECT '{'/'.join(names)}' AS path, {i} AS place, (SELECT count(*) FROM one_{i}) AS n_exact, (SELECT count(*) FROM one_{i} WHERE {where}) AS n_two_phase, (SELECT count(*) FROM (SELECT DISTINCT doc_id, {quoted} FROM whole)) AS n_useful")
        ones = ", ".join(f"one_{i} AS ({answer_sql(baselines._single_path(p, path), sql)})" for i, path in enumerate(p.paths()))
        _add(f"measure_path_matches_{k}", _on(carrier, measures.path_matches, p), f"WITH held AS ({prefix_members_sql(relaxed, sql)}), whole AS ({answer_sql(p, sql)}), {ones} " + " UNION ALL ".join(parts))
        _add(f"measure_memory_{k}", _on(carrier, measures.memory, p), memory_sql(p, sql))
        _add(f"measure_counters_{k}", _on(carrier, kernel.kernel_counters, p, early=True))
    _add("measure_complexity", _on("threads", measures.tree_complexity), f"""{THREADS_SQL}, kids AS (SELECT doc_id, parent_id AS node_id, count(*) AS k FROM nodes GROUP BY ALL),
        labels AS (SELECT n.doc_id, n.label, count(*) AS n, sum(coalesce(k, 0)) AS c FROM nodes n LEFT JOIN kids USING (doc_id, node_id) GROUP BY ALL)
        SELECT doc_id, CAST(sum(n) AS BIGINT) AS query_nodes, CAST(max(n) AS BIGINT) AS same_label, CAST(max(c) AS BIGINT) AS same_label_children FROM labels GROUP BY doc_id""")
    _add("measure_label_bytes", _on("pages", measures.bytes_per_element), f"{PAGES_SQL} SELECT CAST(12 AS BIGINT) AS region_bytes, round(avg(4 * level), 6) AS extended_bytes FROM nodes")


def _streams() -> None:
    for k in ("t1", "x_nav"):
        p = (W.NINE | W.MORE)[k][1]
        _add(f"stream_match_{k}", lambda s, d, p=p: tags.replay(tags.stream_match(tags.file_stream(html.tag_stream(_read("pages")(s, d)), 3), p)), answer_sql(p, PAGES_SQL))
    day = "date_trunc('day', ts)"
    _add("stream_tumbling", lambda s, d: tags.replay(tags.tumbling_counts(tags.event_stream(s, d)), "complete").select(F.date_format("start", "yyyy-MM-dd").alias("day"), "event_type", "n"), f"SELECT strftime({day}, '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY ALL")
    _add("stream_sliding", lambda s, d: tags.replay(tags.sliding_counts(tags.event_stream(s, d)), "complete").select(F.date_format("start", "yyyy-MM-dd").alias("day"), "event_type", "n"),
         f"SELECT strftime(d, '%Y-%m-%d') AS day, event_type, count(*) AS n FROM (SELECT {day} AS d, event_type FROM events UNION ALL SELECT {day} - INTERVAL 1 DAY, event_type FROM events) GROUP BY ALL")
    _add("stream_session", lambda s, d: tags.replay(tags.session_counts(tags.event_stream(s, d, 1)), "complete").groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.sum("n").alias("n")),
         "SELECT user_id, count(*) FILTER (new) AS sessions, count(*) AS n FROM (SELECT user_id, coalesce(ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) >= INTERVAL 6 HOUR, TRUE) AS new FROM events) GROUP BY user_id")


def _more_streams() -> None:
    twice = lambda s, d: tags.file_stream(_read("events")(s, d).select("event_id", "event_type", F.col("ts").cast("timestamp").alias("ts")).withColumn("c", F.explode(F.array(F.lit(1), F.lit(2)))).drop("c"), 1)
    _add("stream_once", lambda s, d: tags.replay(tags.once(twice(s, d), "365 days")).select("event_id", "event_type"), "SELECT event_id, event_type FROM events")
    customers = lambda s, d: _read("customer")(s, d).select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    _add("stream_static_join", lambda s, d: tags.replay(tags.enriched(tags.event_stream(s, d), customers(s, d), "user_id")).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n")), "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY ALL")
    for fmt in ("parquet", "json"):
        _add(f"stream_foreach_batch_{fmt}", lambda s, d, fmt=fmt: tags.through_batches(tags.event_stream(s, d).select("event_id", "user_id", "event_type"), fmt), "SELECT event_id, user_id, event_type FROM events")
    flat = ("doc_id", "node_id", "parent_id", "label")
    for fmt in ("json", "csv"):
        _add(f"sink_{fmt}", _on("pages", lambda n, fmt=fmt: layout.round_trip(n.select(*flat), fmt)), f"{PAGES_SQL} SELECT doc_id, node_id, parent_id, label FROM nodes")
    _add("udf_decode_label", _on("pages", python_udfs.decode_check), f"{PAGES_SQL} SELECT count(*) AS n, CAST(0 AS BIGINT) AS differ FROM nodes")
    prints = f"{PAGES_SQL} SELECT doc_id, md5(string_agg(label, ',' ORDER BY node_id)) AS fingerprint FROM nodes GROUP BY doc_id"
    _add("udaf_fingerprint", _on("pages", python_udfs.fingerprints), prints)
    _add("fn_fingerprint", _on("pages", python_udfs.fingerprints_builtin), prints)

    def grouping_sets(s: SparkSession, d: str) -> DataFrame:
        stored("threads", s, d).select("label", F.col("level").cast("long").alias("level")).createOrReplaceTempView("treematch_levels")
        return s.sql("SELECT label, level, count(*) AS n FROM treematch_levels GROUP BY GROUPING SETS ((label, level), (level), ())")

    _add("agg_grouping_sets", grouping_sets, f"{THREADS_SQL} SELECT label, CAST(level AS BIGINT) AS level, count(*) AS n FROM nodes GROUP BY GROUPING SETS ((label, level), (level), ())")
    turn = lambda t: F.concat(F.lit("<turn role='"), t["role"], F.lit("' place='"), t["turn"].cast("string"), F.lit("'/>"))
    as_xml = lambda s, d: _read("conversations")(s, d).groupBy("conv_id").agg(F.concat(F.lit("<thread>"), F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("turn", "role"))), turn), ""), F.lit("</thread>")).alias("x"))
    _add("xml_records", lambda s, d: records.xml_records(as_xml(s, d), "conv_id", "x", "turn array<struct<_place: long, _role: string>>").select("doc_id", F.explode("turn").alias("t")).select("doc_id", F.col("t._place").alias("place"), F.col("t._role").alias("role")), "SELECT conv_id AS doc_id, CAST(turn AS BIGINT) AS place, role FROM conversations")
    _add("xml_nodes_strict", lambda s, d: records.xml_nodes(as_xml(s, d), "conv_id", "x", strict=True).select("doc_id", "node_id", "parent_id", "label"), "SELECT DISTINCT conv_id AS doc_id, CAST(1 AS BIGINT) AS node_id, CAST(0 AS BIGINT) AS parent_id, 'thread' AS label FROM conversations UNION ALL SELECT conv_id, turn + 2, 1, 'turn' FROM conversations")


def _operators() -> None:
    orders, items = _read("orders"), _read("lineitem")
    _add("filter_attr", _on("pages", lambda n: n.where(F.col("attrs")["href"].isNotNull()).groupBy("label").agg(F.count(F.lit(1)).alias("n"))), r"SELECT 'a' AS label, count(*) AS n FROM (SELECT unnest(regexp_extract_all(regexp_replace(html, '(?is)<!--.*?-->|<script.*?</script>|<style.*?</style>', '', 'g'), '(?i)<a\s[^>]*href=[^>]*>')) FROM pages)")
    _add("filter_like", lambda s, d: orders(s, d).where(F.col("o_orderpriority").like("%URGENT") | F.col("o_orderstatus").isin("F") & F.col("o_totalprice").between(1000, 5000)).select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE o_orderpriority LIKE '%URGENT' OR (o_orderstatus IN ('F') AND o_totalprice BETWEEN 1000 AND 5000)")
    _add("join_parent_child", _on("threads", lambda n: n.alias("a").join(n.alias("b"), (F.col("a.doc_id") == F.col("b.doc_id")) & (F.col("a.node_id") == F.col("b.parent_id"))).select(F.col("a.doc_id").alias("doc_id"), F.col("a.label").alias("above"), F.col("b.label").alias("below"), F.col("b.node_id").alias("node_id"))), f"{THREADS_SQL} SELECT a.doc_id, a.label AS above, b.label AS below, b.node_id FROM nodes a JOIN nodes b ON a.doc_id = b.doc_id AND a.node_id = b.parent_id")
    contained = f"{PAGES_SQL} SELECT a.doc_id, count(*) AS n FROM nodes a JOIN nodes b ON a.doc_id = b.doc_id AND b.node_id > a.node_id AND b.node_id < a.node_id + a.size WHERE a.label = 'article' GROUP BY a.doc_id"
    _add("join_containment", _on("pages", lambda n: n.where("label = 'article'").alias("a").join(n.alias("b"), (F.col("a.doc_id") == F.col("b.doc_id")) & is_ancestor("a", "b")).groupBy(F.col("a.doc_id").alias("doc_id")).agg(F.count(F.lit(1)).alias("n"))), contained)
    _add("join_ancestor_array", _on("pages", lambda n: effects.point_descendant(n.where("label = 'article'"), n).groupBy("doc_id").agg(F.count(F.lit(1)).alias("n"))), contained)

    def binned(nodes: DataFrame, width: int = 16) -> DataFrame:
        a = nodes.where("label = 'article'").select("doc_id", "left_pos", "right_pos", F.explode(F.sequence(F.floor(F.col("left_pos") / width), F.floor(F.col("right_pos") / width))).alias("bin"))
        b = nodes.select("doc_id", F.col("left_pos").alias("at"), F.floor(F.col("left_pos") / width).alias("bin"))
        return a.join(b, ["doc_id", "bin"]).where("at > left_pos AND at < right_pos").groupBy("doc_id").agg(F.count(F.lit(1)).alias("n"))

    _add("join_interval_bins", _on("pages", binned), contained)
    _add("join_broadcast", lambda s, d: _read("customer")(s, d).join(F.broadcast(_read("nation")(s, d)), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("n")), "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
    _add("join_semi", lambda s, d: orders(s, d).join(items(s, d), F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem)")
    _add("join_anti", lambda s, d: orders(s, d).join(items(s, d), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")
    _add("join_left", lambda s, d: _read("customer")(s, d).join(orders(s, d), F.col("c_custkey") == F.col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n")), "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey")
    _add("join_full", lambda s, d: _read("labels")(s, d).select(F.col("doc_id").alias("a")).join(_read("pages")(s, d).select(F.col("page_id").alias("b")), F.col("a") == F.col("b"), "full"), "SELECT a, b FROM (SELECT doc_id AS a FROM labels) FULL JOIN (SELECT page_id AS b FROM pages) ON a = b")
    asof = lambda: Window.partitionBy("doc_id").orderBy("node_id").rowsBetween(Window.unboundedPreceding, -1)  # noqa: E731  made when a session is there
    _add("join_asof", _on("pages", lambda n: n.withColumn("before", F.last(F.when(F.col("label") == "h1", F.col("node_id")), ignorenulls=True).over(asof())).where("label = 'p'").select("doc_id", "node_id", "before")), f"{PAGES_SQL} SELECT a.doc_id, a.node_id, b.node_id AS before FROM nodes a ASOF LEFT JOIN (SELECT * FROM nodes WHERE label = 'h1') b ON a.doc_id = b.doc_id AND a.node_id > b.node_id WHERE a.label = 'p'")
    _add("agg_label_counts", _on("pages", lambda n: n.groupBy("label").agg(F.count(F.lit(1)).alias("n"), F.min("level").cast("long").alias("low"), F.max("level").cast("long").alias("high"))), f"{PAGES_SQL} SELECT label, count(*) AS n, CAST(min(level) AS BIGINT) AS low, CAST(max(level) AS BIGINT) AS high FROM nodes GROUP BY label")
    _add("agg_distinct", _on("pages", lambda n: n.agg(F.countDistinct("doc_id", "label").alias("n"))), f"{PAGES_SQL} SELECT count(*) AS n FROM (SELECT DISTINCT doc_id, label FROM nodes)")
    _add("agg_approx_distinct", lambda s, d: items(s, d).agg(F.approx_count_distinct("l_partkey").alias("n")))
    _add("agg_rollup", _on("threads", lambda n: n.rollup("label", "level").agg(F.count(F.lit(1)).alias("n")).select("label", F.col("level").cast("long").alias("level"), "n")), f"{THREADS_SQL} SELECT label, CAST(level AS BIGINT) AS level, count(*) AS n FROM nodes GROUP BY ROLLUP (label, level)")
    _add("agg_cube", _on("threads", lambda n: n.cube("label", "level").agg(F.count(F.lit(1)).alias("n")).select("label", F.col("level").cast("long").alias("level"), "n")), f"{THREADS_SQL} SELECT label, CAST(level AS BIGINT) AS level, count(*) AS n FROM nodes GROUP BY CUBE (label, level)")
    _add("agg_ordered_list", _on("threads", lambda n: n.groupBy("doc_id").agg(F.concat_ws(",", F.transform(F.array_sort(F.collect_list(F.struct("node_id", "label"))), lambda x: x["label"])).alias("roles"))), f"{THREADS_SQL} SELECT doc_id, string_agg(label, ',' ORDER BY node_id) AS roles FROM nodes GROUP BY doc_id")
    _add("agg_conditional", lambda s, d: items(s, d).groupBy("l_returnflag").agg(F.count_if(F.col("l_discount") > 0).alias("discounted"), F.percentile("l_quantity", 0.5).alias("median")), "SELECT l_returnflag, count(*) FILTER (l_discount > 0) AS discounted, quantile_cont(l_quantity, 0.5) AS median FROM lineitem GROUP BY l_returnflag")
    _add("agg_pivot", _on("threads", lambda n: n.groupBy("doc_id").pivot("label", ["assistant", "system", "user"]).agg(F.count(F.lit(1))).fillna(0)), f"{THREADS_SQL} SELECT doc_id, count(*) FILTER (label = 'assistant') AS assistant, count(*) FILTER (label = 'system') AS system, count(*) FILTER (label = 'user') AS user FROM nodes GROUP BY doc_id")
    by_thread = lambda: Window.partitionBy("doc_id").orderBy("node_id")
    _add("window_ranking", _on("threads", lambda n: n.select("doc_id", "node_id", F.row_number().over(by_thread()).cast("long").alias("rn"), F.dense_rank().over(Window.partitionBy("doc_id").orderBy("label")).cast("long").alias("dr"), F.ntile(2).over(by_thread()).cast("long").alias("half"))), f"{THREADS_SQL} SELECT doc_id, node_id, row_number() OVER w AS rn, dense_rank() OVER (PARTITION BY doc_id ORDER BY label) AS dr, ntile(2) OVER w AS half FROM nodes WINDOW w AS (PARTITION BY doc_id ORDER BY node_id)")
    _add("window_sibling", _on("threads", lambda n: n.select("doc_id", "node_id", F.lag("label").over(by_thread()).alias("before"), F.lead("label").over(by_thread()).alias("after"))), f"{THREADS_SQL} SELECT doc_id, node_id, lag(label) OVER w AS before, lead(label) OVER w AS after FROM nodes WINDOW w AS (PARTITION BY doc_id ORDER BY node_id)")
    _add("window_range", _on("threads", lambda n: n.select("doc_id", "node_id", F.count(F.lit(1)).over(by_thread().rangeBetween(-2, 2)).alias("near"), F.sum("node_id").over(by_thread().rowsBetween(-1, 1)).alias("total"))), f"{THREADS_SQL} SELECT doc_id, node_id, count(*) OVER (PARTITION BY doc_id ORDER BY node_id RANGE BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS near, CAST(sum(node_id) OVER (PARTITION BY doc_id ORDER BY node_id ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING) AS BIGINT) AS total FROM nodes")
    _add("topk_docs", _on("pages", lambda n: n.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")).orderBy(F.col("n").desc(), "doc_id").limit(10)), f"{PAGES_SQL} SELECT doc_id, count(*) AS n FROM nodes GROUP BY doc_id ORDER BY n DESC, doc_id LIMIT 10")
    ids = lambda n, label: n.where(F.col("label") == label).select("doc_id")
    has = lambda label: f"(SELECT doc_id FROM nodes WHERE label = '{label}')"
    _add("set_union", _on("pages", lambda n: ids(n, "br").union(ids(n, "ul"))), f"{PAGES_SQL} {has('br')} UNION ALL {has('ul')}")
    _add("set_intersect", _on("pages", lambda n: ids(n, "br").intersect(ids(n, "script"))), f"{PAGES_SQL} {has('br')} INTERSECT {has('script')}")
    _add("set_except", _on("pages", lambda n: ids(n, "html").subtract(ids(n, "b"))), f"{PAGES_SQL} {has('html')} EXCEPT {has('b')}")
    _add("set_except_all", _on("pages", lambda n: ids(n, "p").exceptAll(ids(n, "b"))), f"{PAGES_SQL} {has('p')} EXCEPT ALL {has('b')}")

    def label_paths(n: DataFrame) -> DataFrame:
        up = n.select("doc_id", F.col("node_id").alias("up"), F.col("label").alias("above"))
        ups = n.select("doc_id", "node_id", "label", F.posexplode_outer("ancestors").alias("k", "up")).join(up, ["doc_id", "up"], "left")
        chain = F.transform(F.array_sort(F.collect_list(F.when(F.col("above").isNotNull(), F.struct("k", "above")))), lambda x: x["above"])
        return ups.groupBy("doc_id", "node_id", "label").agg(chain.alias("c")).select(F.concat_ws("/", F.concat("c", F.array("label"))).alias("path")).groupBy("path").agg(F.count(F.lit(1)).alias("n"))

    _add("fn_label_path", _on("threads", label_paths), f"{THREADS_SQL} SELECT path, count(*) AS n FROM (SELECT string_agg(b.label, '/' ORDER BY b.node_id) AS path FROM nodes a JOIN nodes b ON a.doc_id = b.doc_id AND b.node_id <= a.node_id GROUP BY a.doc_id, a.node_id) GROUP BY path")
    _add("fn_dates", lambda s, d: orders(s, d).groupBy(F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM").alias("month")).agg(F.max(F.datediff(F.lit("1999-01-01"), "o_orderdate")).cast("long").alias("days")), "SELECT strftime(date_trunc('month', o_orderdate), '%Y-%m') AS month, CAST(max(date_diff('day', CAST(o_orderdate AS DATE), DATE '1999-01-01')) AS BIGINT) AS days FROM orders GROUP BY ALL")
    _add("fn_pmod", lambda s, d: orders(s, d).select("o_orderkey", F.pmod(F.col("o_orderkey") - 1000, F.lit(7)).cast("long").alias("r"), F.floor((F.col("o_orderkey") - 1) / 3).cast("long").alias("up")), "SELECT o_orderkey, CAST(((o_orderkey - 1000) % 7 + 7) % 7 AS BIGINT) AS r, CAST(floor((o_orderkey - 1) / 3) AS BIGINT) AS up FROM orders")
    _add("fn_arrays", lambda s, d: _read("embeddings")(s, d).select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"), F.exists("embedding", lambda x: x > 2).cast("int").alias("large")), "SELECT vec_id, CAST(len(list_filter(embedding, lambda x: x > 0)) AS BIGINT) AS positive, CAST(len(list_filter(embedding, lambda x: x > 2)) > 0 AS INTEGER) AS large FROM embeddings")
    _add("fn_json", lambda s, d: _read("events")(s, d).select("event_id", F.get_json_object("props", "$.k").alias("k")), "SELECT event_id, json_extract_string(props, '$.k') AS k FROM events")
    _add("fn_map", lambda s, d: _read("events")(s, d).select("event_id", F.map_from_entries(F.array(F.struct(F.col("event_type"), F.col("value"))))[F.lit("purchase")].alias("spent")), "SELECT event_id, CASE WHEN event_type = 'purchase' THEN value END AS spent FROM events")

    def from_sql(s: SparkSession, d: str) -> DataFrame:
        sql_surface.register(s)
        stored("pages", s, d).select("doc_id", "node_id", "label", "left_pos", "right_pos", "level").createOrReplaceTempView("treematch_nodes")
        return s.sql("SELECT doc_id, answer FROM match_pattern('//p//p//b', TABLE(SELECT * FROM treematch_nodes) PARTITION BY doc_id ORDER BY left_pos)")

    nested = W.MORE["x_nested"][1]
    _add("sql_match_pattern", from_sql, f"SELECT doc_id, {" || '|' || ".join(f'CAST("{n.name}" AS VARCHAR)' for n in nested.returned)} AS answer FROM ({answer_sql(nested, PAGES_SQL)})")

    def members_from_sql(s: SparkSession, d: str) -> DataFrame:
        _table(stored("threads", s, d)).createOrReplaceTempView("nodes_of_threads")
        return s.sql(members_sql(W.DUPLICATES["below_desc"][1], "WITH nodes AS (SELECT * FROM nodes_of_threads)"))

    _add("sql_members", members_from_sql, members_sql(W.DUPLICATES["below_desc"][1], THREADS_SQL))


for _family in (_trees, _matching, _steps, _baselines, _measures, _experiments, _streams, _more_streams, _operators):
    _family()
_add("entry", _Q["enum_b1"], _SQL["enum_b1"])


def queries() -> dict[str, Query]:
    return dict(_Q)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)


__all__ = ["oracle_sql", "queries"]
