"""Pattern matching from SQL: a table function over a NODES table."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="doc_id bigint, answer string")
class MatchPattern:
    """``SELECT * FROM match_pattern('//a/b', TABLE(nodes) PARTITION BY doc_id ORDER BY left_pos)``: the ids of an answer, joined by a bar."""

    def __init__(self):
        self.rows, self.pattern, self.doc_id = [], None, None

    def eval(self, pattern: str, row):
        self.pattern, self.doc_id = pattern, row["doc_id"]
        self.rows.append((row["node_id"], row["label"], row["left_pos"], row["right_pos"], row["level"]))

    def terminate(self):
        from treematch.operators.kernel import match_document
        from treematch.plans.pattern import parse_path

        if self.pattern is not None:
            found, _ = match_document(self.rows, parse_path(self.pattern))
            for t in found:
                yield self.doc_id, "|".join("" if x is None else str(x) for x in t)


def register(spark: SparkSession) -> None:
    spark.udtf.register("match_pattern", MatchPattern)
