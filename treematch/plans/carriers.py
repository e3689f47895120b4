"""The trees that stand for the data sets: how Spark builds each, and the SQL that defines the same nodes."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from treematch.sources import html, records, relational

_ITEMS = f"items AS (SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY {', '.join(relational.ITEM_ORDER)}) AS item_no FROM lineitem)"

# Sizes from ranks and levels: a subtree ends before the next node on the same or a higher level.
_SIZED = """
 ends AS (SELECT a.doc_id, a.node_id, min(b.node_id) AS stop FROM flat a JOIN flat b ON a.doc_id = b.doc_id AND b.node_id > a.node_id AND b.level <= a.level GROUP BY ALL),
 lasts AS (SELECT doc_id, max(node_id) + 1 AS stop FROM flat GROUP BY doc_id),
 nodes AS (SELECT f.doc_id, f.node_id, coalesce(p.node_id, 0) AS parent_id, f.label, f.level, coalesce(e.stop, l.stop) - f.node_id AS size, f.value
  FROM flat f JOIN lasts l ON f.doc_id = l.doc_id LEFT JOIN ends e ON e.doc_id = f.doc_id AND e.node_id = f.node_id
  ASOF LEFT JOIN flat p ON p.doc_id = f.doc_id AND p.level = f.level - 1 AND f.node_id > p.node_id)"""

_RANKED = " flat AS (SELECT doc_id, label, level, value, row_number() OVER (PARTITION BY doc_id ORDER BY s1, s2, s3) AS node_id FROM raw),"

PAGES_SQL = r"""WITH RECURSIVE tok AS (
  SELECT page_id AS doc_id, unnest(toks) AS tok, generate_subscripts(toks, 1) AS k FROM (
   SELECT page_id, list_filter(regexp_extract_all(html, '(?is)<!--.*?-->|<!doctype[^>]*>|<script.*?</script>|<style.*?</style>|</?[a-z][^>]*>'), lambda x: NOT starts_with(x, '<!')) AS toks FROM pages)),
 kinds AS (SELECT doc_id, k, name, CASE WHEN starts_with(tok, '</') THEN 'close' WHEN name IN ('br', 'meta', 'img', 'hr', 'input', 'link', 'script', 'style') OR regexp_matches(tok, '^[^>]*/>') THEN 'leaf' ELSE 'open' END AS kind
  FROM (SELECT *, lower(regexp_extract(tok, '^</?([a-zA-Z][a-zA-Z0-9]*)', 1)) AS name FROM tok)),
 replay AS (
  SELECT DISTINCT doc_id, CAST(0 AS BIGINT) AS k, CAST([] AS VARCHAR[]) AS labels, CAST([] AS BIGINT[]) AS ids, CAST(0 AS BIGINT) AS n, CAST(NULL AS VARCHAR) AS label, CAST(0 AS BIGINT) AS parent_id, CAST(0 AS BIGINT) AS level FROM kinds
  UNION ALL
  SELECT doc_id, k, CASE WHEN kind = 'open' THEN list_append(labels, name) WHEN kind = 'close' AND hit > 0 THEN labels[1:hit - 1] ELSE labels END,
   CASE WHEN kind = 'open' THEN list_append(ids, n + 1) WHEN kind = 'close' AND hit > 0 THEN ids[1:hit - 1] ELSE ids END,
   CASE WHEN kind = 'close' THEN n ELSE n + 1 END, CASE WHEN kind <> 'close' THEN name END, coalesce(ids[len(ids)], 0), len(ids) + 1
  FROM (SELECT t.doc_id, t.k, t.name, t.kind, r.labels, r.ids, r.n, CASE WHEN list_contains(r.labels, t.name) THEN len(r.labels) + 1 - list_position(list_reverse(r.labels), t.name) ELSE 0 END AS hit
   FROM replay r JOIN kinds t ON t.doc_id = r.doc_id AND t.k = r.k + 1)),
 flat AS (SELECT doc_id, n AS node_id, label, level, CAST(NULL AS VARCHAR) AS value FROM replay WHERE label IS NOT NULL),""" + _SIZED

ORDERS_SQL = f"""WITH {_ITEMS},
 raw AS (
  SELECT o_orderkey AS doc_id, s AS s1, 0 AS s2, 0 AS s3, label, level, CASE label WHEN 'order' THEN CAST(o_orderkey AS VARCHAR) WHEN 'priority' THEN o_orderpriority WHEN 'status' THEN o_orderstatus WHEN 'orderdate' THEN strftime(o_orderdate, '%Y-%m-%d') END AS value
  FROM orders, (VALUES (0, 'catalog', 1), (1, 'order', 2), (2, 'priority', 3), (3, 'status', 3), (4, 'orderdate', 3)) t(s, label, level)
  UNION ALL SELECT l_orderkey, 9, item_no, 0, 'item', 3, CAST(l_quantity AS VARCHAR) FROM items WHERE l_orderkey IN (SELECT o_orderkey FROM orders)),
{_RANKED}{_SIZED}"""

SITES_SQL = f"""WITH {_ITEMS},
 cust AS (SELECT * FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey),
 ord AS (SELECT * FROM orders WHERE o_custkey IN (SELECT c_custkey FROM cust)),
 it AS (SELECT * FROM items JOIN ord ON l_orderkey = o_orderkey),
 raw AS (
  SELECT c_custkey AS doc_id, s AS s1, 0 AS s2, 0 AS s3, label, level, CASE label WHEN 'region' THEN r_name WHEN 'nation' THEN n_name WHEN 'customer' THEN CAST(c_custkey AS VARCHAR) WHEN 'account' THEN CAST(c_acctbal AS VARCHAR) END AS value
  FROM cust, (VALUES (-9, 'site', 1), (-8, 'region', 2), (-7, 'nation', 3), (-6, 'customers', 4), (-5, 'customer', 5), (-4, 'account', 6), (-2, 'orders', 6)) t(s, label, level)
  UNION ALL SELECT c_custkey, -3, 0, 0, 'credit', 7, NULL FROM cust WHERE c_acctbal > {relational.CREDIT_ABOVE}
  UNION ALL SELECT o_custkey, o_orderkey, s, 0, label, level, CASE label WHEN 'order' THEN CAST(o_orderkey AS VARCHAR) WHEN 'priority' THEN o_orderpriority WHEN 'status' THEN o_orderstatus ELSE strftime(o_orderdate, '%Y-%m-%d') END
  FROM ord, (VALUES (0, 'order', 7), (1, 'priority', 8), (2, 'status', 8), (3, 'orderdate', 8)) t(s, label, level)
  UNION ALL SELECT o_custkey, o_orderkey, 4, 0, 'urgent', 8, NULL FROM ord WHERE o_orderpriority = '{relational.URGENT}'
  UNION ALL SELECT o_custkey, l_orderkey, item_no + 4, 0, 'item', 8, CAST(l_quantity AS VARCHAR) FROM it
  UNION ALL SELECT o_custkey, l_orderkey, item_no + 4, 1, 'returned', 9, NULL FROM it WHERE l_returnflag = 'R'
  UNION ALL SELECT o_custkey, l_orderkey, item_no + 4, 2, 'discount', 9, NULL FROM it WHERE l_discount > 0),
{_RANKED}{_SIZED}"""

THREADS_SQL = """WITH nodes AS (SELECT conv_id AS doc_id, turn + 1 AS node_id, turn AS parent_id, role AS label, turn + 1 AS level,
  count(*) OVER (PARTITION BY conv_id) - turn AS size, text AS value FROM conversations)"""

SESSIONS_SQL = f"""WITH gaps AS (SELECT *, coalesce(ts - lag(ts) OVER u > INTERVAL 6 HOUR, FALSE) AS new FROM events WINDOW u AS (PARTITION BY user_id ORDER BY ts, event_id)),
 ses AS (SELECT *, sum(CAST(new AS INT)) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS session, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM gaps),
 raw AS (SELECT DISTINCT user_id AS doc_id, CAST(-1 AS BIGINT) AS s1, CAST(0 AS BIGINT) AS s2, 0 AS s3, 'user' AS label, 1 AS level, CAST(NULL AS VARCHAR) AS value FROM ses
  UNION ALL SELECT DISTINCT user_id, session, -1, 0, 'session', 2, NULL FROM ses
  UNION ALL SELECT user_id, session, k, 0, event_type, 3, CAST(event_id AS VARCHAR) FROM ses
  UNION ALL SELECT user_id, session, k, 1, 'prop', 4, json_extract_string(props, '$.k') FROM ses WHERE json_extract_string(props, '$.k') IS NOT NULL),
{_RANKED}{_SIZED}"""

TEXTS_SQL = f"""WITH lines AS (SELECT doc_id, unnest(x) AS line, generate_subscripts(x, 1) AS k FROM (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS x FROM documents)),
 raw AS (SELECT doc_id, s AS s1, 0 AS s2, 0 AS s3, label, level, CASE label WHEN 'lang' THEN lang WHEN 'source' THEN source END AS value FROM documents, (VALUES (0, 'doc', 1), (1, 'lang', 2), (2, 'source', 2)) t(s, label, level)
  UNION ALL SELECT doc_id, 3, s, 0, label, level, CASE label WHEN 'quality' THEN CAST(quality AS VARCHAR) WHEN 'toxic' THEN CAST(toxic AS VARCHAR) END FROM labels, (VALUES (0, 'label', 2), (1, 'quality', 3), (2, 'toxic', 3)) t(s, label, level) WHERE doc_id IN (SELECT doc_id FROM documents)
  UNION ALL SELECT doc_id, 4, k, 0, 'line', 2, line FROM lines),
{_RANKED}{_SIZED}"""

HEAP_SQL = """WITH RECURSIVE flat AS (SELECT p_partkey + 1 AS node_id, CASE WHEN p_partkey > 0 THEN (p_partkey - 1) // 3 + 1 ELSE 0 END AS parent_id, p_type AS label FROM part),
 closure AS (SELECT node_id, parent_id AS above, 1 AS far FROM flat WHERE parent_id > 0 UNION ALL SELECT c.node_id, f.parent_id, far + 1 FROM closure c JOIN flat f ON c.above = f.node_id WHERE f.parent_id > 0)"""


HUB_SQL = f"""WITH {_ITEMS}, nodes AS (SELECT CAST(0 AS BIGINT) AS doc_id, CAST(1 AS BIGINT) AS node_id, CAST(0 AS BIGINT) AS parent_id, 'site' AS label, 1 AS level, CAST(1000000000000000 AS BIGINT) AS size
  UNION ALL SELECT 0, 2, 1, 'orders', 2, 999999999999999
  UNION ALL SELECT 0, 10 + 1000 * o_orderkey, 2, 'order', 3, 1000 FROM orders
  UNION ALL SELECT 0, 11 + 1000 * o_orderkey, 10 + 1000 * o_orderkey, 'urgent', 4, 1 FROM orders WHERE o_orderpriority = '1-URGENT'
  UNION ALL SELECT 0, 110 + 1000 * l_orderkey + item_no, 10 + 1000 * l_orderkey, 'item', 4, 1 FROM items WHERE l_orderkey IN (SELECT o_orderkey FROM orders))"""


@dataclass(frozen=True)
class Carrier:
    build: Callable[[SparkSession, str], DataFrame]
    sql: str
    engine: str = "window"


_STORED: dict[tuple[str, str, str], DataFrame] = {}


def stored(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """The carrier as a table in the shared folder, built once per application and input: queries match, they don't parse again."""
    from treematch.functions.tables import materialize

    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _STORED or _STORED[key].sparkSession._jsparkSession.sparkContext().isStopped():
        _STORED[key] = materialize(CARRIERS[name].build(spark, sf_dir), f"nodes-{name}")
    return _STORED[key]


_LABELS: dict[tuple[str, str, str], tuple] = {}


def stored_labels(name: str, spark: SparkSession, sf_dir: str) -> tuple:
    """The leaf-label method's labels of a carrier, made once beside its nodes."""
    from treematch.operators.baselines import store_labels

    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _LABELS or _LABELS[key][1].sparkSession._jsparkSession.sparkContext().isStopped():
        _LABELS[key] = store_labels(stored(name, spark, sf_dir))
    return _LABELS[key]


def leaf_labels(name: str, spark: SparkSession, sf_dir: str, p) -> tuple[DataFrame, tuple]:
    """What the leaf-label method needs for one pattern: nodes with what labels are made of (those that are stored, if they are, else without values,
    positions and ancestors), and the labels of the pattern's leaves."""
    from treematch.functions.tables import materialize
    from treematch.operators.baselines import store_labels

    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key in _STORED and not _STORED[key].sparkSession._jsparkSession.sparkContext().isStopped():
        nodes = _STORED[key]
    else:
        nodes = materialize(CARRIERS[name].build(spark, sf_dir).select("doc_id", "node_id", "parent_id", "label", "level"), f"narrow-{name}")
    leaves = {path[-1].label for path in p.paths()}
    return nodes, store_labels(nodes, None if "*" in leaves else leaves)


def _read(name: str):
    return lambda spark, sf: spark.read.parquet(f"{sf}/{name}.parquet")


CARRIERS = {
    "pages": Carrier(lambda s, d: html.html_nodes(_read("pages")(s, d)), PAGES_SQL),
    "orders": Carrier(relational.order_records, ORDERS_SQL),
    "sites": Carrier(relational.customer_sites, SITES_SQL),
    "threads": Carrier(lambda s, d: records.thread_nodes(_read("conversations")(s, d)), THREADS_SQL),
    "sessions": Carrier(lambda s, d: records.session_nodes(_read("events")(s, d)), SESSIONS_SQL),
    "hub": Carrier(relational.site_hub, HUB_SQL, "joins"),
    "texts": Carrier(lambda s, d: records.text_nodes(_read("documents")(s, d), _read("labels")(s, d)), TEXTS_SQL),
}
