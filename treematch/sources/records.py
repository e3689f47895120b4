"""Threads, sessions, texts and nested values to NODES."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from treematch.model import SCHEMA, encode


def thread_nodes(conversations: DataFrame) -> DataFrame:
    """A reply chain per conversation: turn n + 1 is the child of turn n, the label is the role. Positions have a closed form."""
    n = F.count(F.lit(1)).over(Window.partitionBy("conv_id"))
    rank = F.col("turn") + 1
    return conversations.select(
        F.col("conv_id").alias("doc_id"), rank.alias("node_id"), F.col("turn").alias("parent_id"), F.col("role").alias("label"), rank.alias("left_pos"),
        (2 * n - F.col("turn")).alias("right_pos"), rank.cast("int").alias("level"), F.when(F.col("turn") > 0, F.sequence(F.lit(1), F.col("turn"))).otherwise(F.array().cast("array<long>")).cast("array<long>").alias("ancestors"),
        F.col("text").alias("value"), F.lit(None).cast("map<string,string>").alias("attrs"),
    )


def sessions(events: DataFrame, gap_hours: int = 6) -> DataFrame:
    """Events with the number of their user's session; one starts after a gap above ``gap_hours``."""
    by_user = Window.partitionBy("user_id").orderBy("ts", "event_id")
    new = F.coalesce((F.col("ts") - F.lag("ts").over(by_user) > F.make_dt_interval(hours=F.lit(gap_hours))).cast("long"), F.lit(0))
    return events.withColumn("session", F.sum(new).over(by_user.rowsBetween(Window.unboundedPreceding, 0)))


def session_nodes(events: DataFrame, gap_hours: int = 6) -> DataFrame:
    """user > session > event type > prop: a document per user."""
    e = sessions(events.select("event_id", "ts", "user_id", "event_type", "props"), gap_hours)
    nul = F.lit(None).cast("string").alias("value")
    zero = F.lit(0).cast("long")
    users = e.select(F.col("user_id").alias("doc_id")).distinct().select("doc_id", F.lit(-1).cast("long").alias("s1"), zero.alias("s2"), zero.alias("s3"), F.lit("user").alias("label"), F.lit(1).alias("level"), nul)
    of = e.groupBy(F.col("user_id").alias("doc_id"), F.col("session").alias("s1")).agg(F.lit(-1).cast("long").alias("s2")).select("doc_id", "s1", "s2", zero.alias("s3"), F.lit("session").alias("label"), F.lit(2).alias("level"), nul)
    ranked = e.withColumn("s2", F.row_number().over(Window.partitionBy("user_id").orderBy("ts", "event_id")).cast("long"))
    kinds = ranked.select(F.col("user_id").alias("doc_id"), F.col("session").alias("s1"), "s2", zero.alias("s3"), F.col("event_type").alias("label"), F.lit(3).alias("level"), F.col("event_id").cast("string").alias("value"))
    props = ranked.select(F.col("user_id").alias("doc_id"), F.col("session").alias("s1"), "s2", F.lit(1).cast("long").alias("s3"), F.lit("prop").alias("label"), F.lit(4).alias("level"), F.get_json_object("props", "$.k").alias("value")).where("value is not null")
    return encode(users.unionByName(of).unionByName(kinds).unionByName(props), ["s1", "s2", "s3"], 4)


def text_nodes(documents: DataFrame, labels: DataFrame) -> DataFrame:
    """doc > lang, source, label > quality, toxic (labelled documents only), line*."""
    d, l = documents.select("doc_id", "text", "lang", "source"), labels.select("doc_id", "quality", "toxic")  # noqa: E741
    lit = lambda k: F.lit(k).cast("long")

    def rows(df, s1, s2, label, level, value):
        return df.select("doc_id", s1.cast("long").alias("s1"), s2.cast("long").alias("s2"), F.lit(label).alias("label"), F.lit(level).alias("level"), value.cast("string").alias("value"))

    nul, known = F.lit(None), l.join(d, "doc_id", "left_semi")
    lines = d.select("doc_id", F.posexplode(F.split(F.coalesce("text", F.lit("")), "\n")).alias("k", "line"))
    parts = [
        rows(d, lit(0), lit(0), "doc", 1, nul), rows(d, lit(1), lit(0), "lang", 2, F.col("lang")), rows(d, lit(2), lit(0), "source", 2, F.col("source")),
        rows(known, lit(3), lit(0), "label", 2, nul), rows(known, lit(3), lit(1), "quality", 3, F.col("quality")), rows(known, lit(3), lit(2), "toxic", 3, F.col("toxic")),
        rows(lines, lit(4), F.col("k"), "line", 2, F.col("line")),
    ]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return encode(out, ["s1", "s2"], 3)


def array_nodes(df: DataFrame, id_column: str, array_column: str) -> DataFrame:
    """vec > dim*: an array's entries as leaves, in closed form."""
    n = F.size(array_column)
    root = df.where(n >= 0).select(F.col(id_column).alias("doc_id"), n.alias("n"), F.lit(-1).alias("k"), F.lit(None).cast("string").alias("value"))
    dims = df.select(F.col(id_column).alias("doc_id"), n.alias("n"), F.posexplode(array_column).alias("k", "v")).select("doc_id", "n", "k", F.col("v").cast("string").alias("value"))
    top = F.col("k") < 0
    return root.unionByName(dims).select(
        F.col("doc_id").cast("long"), (F.col("k") + 2).cast("long").alias("node_id"), F.when(top, 0).otherwise(1).cast("long").alias("parent_id"), F.when(top, "vec").otherwise("dim").alias("label"),
        F.when(top, 1).otherwise(2 * F.col("k") + 2).cast("long").alias("left_pos"), F.when(top, 2 * F.col("n") + 2).otherwise(2 * F.col("k") + 3).cast("long").alias("right_pos"),
        F.when(top, 1).otherwise(2).cast("int").alias("level"), F.when(top, F.array().cast("array<long>")).otherwise(F.array(F.lit(1).cast("long"))).alias("ancestors"), "value", F.lit(None).cast("map<string,string>").alias("attrs"),
    )


def json_nodes(df: DataFrame, id_column: str, json_column: str) -> DataFrame:
    """A flat JSON object as record > one leaf per key, in key order. Text that isn't an object gives no nodes."""
    m = F.from_json(json_column, "map<string,string>")
    entries = df.select(F.col(id_column).alias("doc_id"), F.posexplode(F.array_sort(F.map_entries(m))).alias("k", "e")).select("doc_id", (F.col("k") + 1).cast("long").alias("s1"), F.col("e.key").alias("label"), F.lit(2).alias("level"), F.col("e.value").alias("value"))
    roots = df.where(m.isNotNull()).select(F.col(id_column).alias("doc_id"), F.lit(0).cast("long").alias("s1"), F.lit("record").alias("label"), F.lit(1).alias("level"), F.lit(None).cast("string").alias("value"))
    return encode(roots.unionByName(entries), ["s1"], 2)


def xml_nodes(df: DataFrame, id_column: str, xml_column: str, strict: bool = False) -> DataFrame:
    """XML text to NODES by the tag reader of ``html``: names in lower case, one closing policy for both. ``strict`` raises an error where a text
    isn't well formed, as Spark's own XML parser sees it."""
    from treematch.sources.html import html_nodes

    if strict:
        parsed = F.from_xml(xml_column, "_corrupt_record string", {"mode": "PERMISSIVE", "columnNameOfCorruptRecord": "_corrupt_record"})
        bad = F.raise_error(F.concat(F.lit("not well formed: "), F.col(id_column).cast("string")))
        df = df.withColumn(xml_column, F.when(parsed["_corrupt_record"].isNotNull(), bad).otherwise(F.col(xml_column)))
    return html_nodes(df, id_column, xml_column)


def xml_records(df: DataFrame, id_column: str, xml_column: str, schema: str) -> DataFrame:
    """XML text of a known shape to columns, by Spark's parser: ``schema`` as in ``from_xml``."""
    return df.select(F.col(id_column).alias("doc_id"), F.from_xml(xml_column, schema).alias("record")).select("doc_id", "record.*")


__all__ = ["SCHEMA", "array_nodes", "json_nodes", "session_nodes", "sessions", "text_nodes", "thread_nodes", "xml_nodes", "xml_records"]
