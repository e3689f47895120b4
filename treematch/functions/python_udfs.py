"""Functions in Python where a check or a user's own code needs one; built-ins are preferred elsewhere."""

from __future__ import annotations

import hashlib

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treematch.operators.baselines import alphabets, decode, extended_labels


def decode_check(nodes: DataFrame) -> DataFrame:
    """Extended labels decoded by the built-in expression and by a pandas UDF: elements, and those on which they differ or miss the element's label."""
    alphabet = alphabets(nodes)

    @F.pandas_udf("array<string>")
    def by_hand(labels: pd.Series) -> pd.Series:
        def path(xs) -> list[str]:
            out: list[str] = []
            for x in xs:
                options = alphabet[out[-1] if out else ""]
                out.append(options[x % len(options)])
            return out

        return labels.map(path)

    both = extended_labels(nodes, alphabet).select("label", decode(F.col("ext_label"), alphabet).alias("a"), by_hand("ext_label").alias("b"))
    same = (F.col("a") == F.col("b")) & (F.element_at("b", -1) == F.col("label"))
    return both.agg(F.count(F.lit(1)).alias("n"), F.count_if(~same).alias("differ"))


def fingerprints(nodes: DataFrame) -> DataFrame:
    """A digest of every document's labels in order, by a grouped-aggregate pandas UDF."""

    @F.pandas_udf("string")
    def digest(labels: pd.Series, places: pd.Series) -> str:
        ordered = labels.to_numpy()[places.to_numpy().argsort()]
        return hashlib.md5(",".join(ordered).encode()).hexdigest()

    return nodes.groupBy("doc_id").agg(digest("label", "node_id").alias("fingerprint"))


def fingerprints_builtin(nodes: DataFrame) -> DataFrame:
    """The same by built-in functions, without Python."""
    labels = F.transform(F.array_sort(F.collect_list(F.struct("node_id", "label"))), lambda x: x["label"])
    return nodes.groupBy("doc_id").agg(F.md5(F.array_join(labels, ",").cast("binary")).alias("fingerprint"))


__all__ = ["decode_check", "fingerprints", "fingerprints_builtin"]
