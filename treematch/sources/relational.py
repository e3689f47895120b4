"""Foreign keys to trees. Every record tree is a document of its own, with the few nodes above it repeated as its spine, so that
documents stay small however large the tables are; ``site_hub`` is the other extreme, one document for all.

Items of an order have no key (rows repeat order key and line number); they are numbered by all their columns."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from treematch.model import encode

ITEM_ORDER = (
    "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate",
)
CREDIT_ABOVE = 5000
URGENT = "1-URGENT"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def numbered_items(lineitem: DataFrame) -> DataFrame:
    """Items with their number in the order, from 1."""
    return lineitem.withColumn("item_no", F.row_number().over(Window.partitionBy("l_orderkey").orderBy(*ITEM_ORDER)).cast("long"))


def _rows(df: DataFrame, doc: str, s1: Column, s2: Column, s3: Column, label: str, level: int, value: Column | None = None) -> DataFrame:
    return df.select(
        F.col(doc).alias("doc_id"), s1.cast("long").alias("s1"), s2.cast("long").alias("s2"), s3.cast("long").alias("s3"),
        F.lit(label).alias("label"), F.lit(level).alias("level"), (F.lit(None) if value is None else value).cast("string").alias("value"),
    )


def _each(df: DataFrame, doc: str, nodes: list[tuple]) -> DataFrame:
    """The nodes that every row stands for, in one pass over the rows: (s1, s2, s3, label, level, value, the test of a node that not every row has)."""

    def one(s1: Column, s2: Column, s3: Column, label: str, level: int, value: Column | None, test: Column | None) -> Column:
        node = F.struct(
            s1.cast("long").alias("s1"), s2.cast("long").alias("s2"), s3.cast("long").alias("s3"), F.lit(label).alias("label"), F.lit(level).alias("level"),
            (F.lit(None) if value is None else value).cast("string").alias("value"),
        )
        return node if test is None else F.when(test, node)

    return df.select(F.col(doc).alias("doc_id"), F.explode(F.array(*(one(*n) for n in nodes))).alias("n")).where(F.col("n").isNotNull()).select("doc_id", "n.*")


def _union(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def order_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    """catalog > order > priority, status, orderdate, item*; a document per order."""
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_orderpriority", "o_orderstatus", "o_orderdate")
    i = numbered_items(table(spark, sf_dir, "lineitem"))
    zero = F.lit(0)
    fixed = [("catalog", 1, None), ("order", 2, F.col("o_orderkey")), ("priority", 3, F.col("o_orderpriority")), ("status", 3, F.col("o_orderstatus")), ("orderdate", 3, F.date_format("o_orderdate", "yyyy-MM-dd"))]
    nodes = [_rows(o, "o_orderkey", F.lit(k), zero, zero, label, level, value) for k, (label, level, value) in enumerate(fixed)]
    items = _rows(i.join(o, i["l_orderkey"] == o["o_orderkey"], "left_semi"), "l_orderkey", F.lit(9), F.col("item_no"), zero, "item", 3, F.col("l_quantity"))
    return encode(_union([*nodes, items]), ["s1", "s2", "s3"], 3)


def customer_sites(spark: SparkSession, sf_dir: str) -> DataFrame:
    """site > region > nation > customers > customer > account > credit?, orders > order > priority, status, orderdate, urgent?, item > returned?,
    discount?; a document per customer."""
    c = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_acctbal")
    n = table(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey", "n_name")
    r = table(spark, sf_dir, "region").select("r_regionkey", "r_name")
    c = c.join(n, c["c_nationkey"] == n["n_nationkey"]).join(r, n["n_regionkey"] == r["r_regionkey"])
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderpriority", "o_orderstatus", "o_orderdate")
    o = o.join(c.select("c_custkey"), o["o_custkey"] == c["c_custkey"], "left_semi")
    i = numbered_items(table(spark, sf_dir, "lineitem")).select("l_orderkey", "item_no", "l_quantity", "l_returnflag", "l_discount")
    i = i.join(o.select("o_orderkey", "o_custkey"), i["l_orderkey"] == o["o_orderkey"])
    zero, key, item = F.lit(0), F.col("o_orderkey"), F.col("item_no") + 4
    spine = [("site", 1, None), ("region", 2, F.col("r_name")), ("nation", 3, F.col("n_name")), ("customers", 4, None), ("customer", 5, F.col("c_custkey")), ("account", 6, F.col("c_acctbal"))]
    of_customer = [(F.lit(k - 9), zero, zero, label, level, value, None) for k, (label, level, value) in enumerate(spine)]
    of_customer += [(F.lit(-3), zero, zero, "credit", 7, None, F.col("c_acctbal") > CREDIT_ABOVE), (F.lit(-2), zero, zero, "orders", 6, None, None)]
    fixed = [("order", 7, key), ("priority", 8, F.col("o_orderpriority")), ("status", 8, F.col("o_orderstatus")), ("orderdate", 8, F.date_format("o_orderdate", "yyyy-MM-dd"))]
    of_order = [(key, F.lit(k), zero, label, level, value, None) for k, (label, level, value) in enumerate(fixed)]
    of_order.append((key, F.lit(4), zero, "urgent", 8, None, F.col("o_orderpriority") == URGENT))
    of_item = [
        (F.col("l_orderkey"), item, zero, "item", 8, F.col("l_quantity"), None),
        (F.col("l_orderkey"), item, F.lit(1), "returned", 9, None, F.col("l_returnflag") == "R"), (F.col("l_orderkey"), item, F.lit(2), "discount", 9, None, F.col("l_discount") > 0),
    ]
    parts = [_each(c, "c_custkey", of_customer), _each(o, "o_custkey", of_order), _each(i, "o_custkey", of_item)]
    return encode(_union(parts), ["s1", "s2", "s3"], 9)


def site_hub(spark: SparkSession, sf_dir: str) -> DataFrame:
    """site > orders > order > urgent?, item: one document, ids and ancestor lists made of keys (no positions, no sort), so that it
    may be as large as the tables. Ids: site 1, orders 2, order 10 + 1000 * key, urgent one more, items 100 and up more."""
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_orderpriority")
    i = numbered_items(table(spark, sf_dir, "lineitem")).select("l_orderkey", "item_no")
    i = i.join(o.select("o_orderkey"), i["l_orderkey"] == o["o_orderkey"], "left_semi")
    order_id = lambda key: F.lit(10) + F.col(key) * 1000

    def rows(df, node, label, level, ancestors):
        return df.select(
            F.lit(0).cast("long").alias("doc_id"), node.cast("long").alias("node_id"), F.coalesce(F.try_element_at(ancestors, F.lit(-1)), F.lit(0)).cast("long").alias("parent_id"),
            F.lit(label).alias("label"), F.lit(level).alias("level"), ancestors.alias("ancestors"),
        )

    one = spark.range(1)
    chain = lambda *ids: F.array(*(x.cast("long") for x in ids))
    site, hub = F.lit(1), F.lit(2)
    top = one.select(F.lit(0).cast("long").alias("doc_id"), F.lit(1).cast("long").alias("node_id"), F.lit(0).cast("long").alias("parent_id"), F.lit("site").alias("label"), F.lit(1).alias("level"), F.array().cast("array<long>").alias("ancestors"))
    return _union([
        top, rows(one, hub, "orders", 2, chain(site)), rows(o, order_id("o_orderkey"), "order", 3, chain(site, hub)),
        rows(o.where(F.col("o_orderpriority") == URGENT), order_id("o_orderkey") + 1, "urgent", 4, chain(site, hub, order_id("o_orderkey"))),
        rows(i, order_id("l_orderkey") + 100 + F.col("item_no"), "item", 4, chain(site, hub, order_id("l_orderkey"))),
    ])


def heap_nodes(part: DataFrame) -> DataFrame:
    """Parent pointers to NODES: part k hangs below part (k - 1) div 3. Ancestor lists grow by doubling (a list is joined to the list of its
    first entry), so the number of joins is the log of the depth; ids are the parts' keys plus one."""
    df = part.select(
        F.lit(0).cast("long").alias("doc_id"), (F.col("p_partkey") + 1).alias("node_id"),
        F.when(F.col("p_partkey") > 0, F.floor((F.col("p_partkey") - 1) / 3) + 1).otherwise(0).cast("long").alias("parent_id"), F.col("p_type").alias("label"),
    )
    return from_parents(df)


def from_parents(rows: DataFrame, max_rounds: int = 40) -> DataFrame:
    """(doc_id, node_id, parent_id, label) with level and ancestors. Pointers that form a ring raise an error."""
    from treematch.functions.tables import materialize

    lists = rows.withColumn("ancestors", F.when(F.col("parent_id") == 0, F.array().cast("array<long>")).otherwise(F.array("parent_id")))
    lists = materialize(lists.withColumn("done", F.col("parent_id") == 0), "ancestors")
    for _ in range(max_rounds):
        if lists.where("not done").isEmpty():
            return lists.withColumn("level", F.size("ancestors") + 1).drop("done")
        above = lists.select(F.col("doc_id").alias("__d"), F.col("node_id").alias("__n"), F.col("ancestors").alias("__a"), F.col("done").alias("__done"))
        joined = lists.join(above, (F.col("doc_id") == F.col("__d")) & (F.get("ancestors", F.lit(0)) == F.col("__n")) & ~F.col("done"), "left")
        lists = materialize(
            joined.select(*rows.columns, F.concat(F.coalesce("__a", F.array().cast("array<long>")), "ancestors").alias("ancestors"), (F.col("done") | F.coalesce("__done", F.lit(False)) | F.col("__n").isNull()).alias("done")),
            "ancestors",
        )
    raise ValueError("parent pointers form a ring")
