"""op8's keys are exchanged and gone before its answers are, and of its tables the scored documents alone stay."""

import os

from pyspark.sql import functions as F

from treematch.llm import common, context_mixing


def held(spark):
    root = f"{common.shared_dir(spark)}/tables".removeprefix("file://")
    return set(os.listdir(root)) if os.path.isdir(root) else set()


def test_one_table_stays(spark, monkeypatch):
    rows = [(k, " ".join(f"w{(k * j) % 17}" for j in range(40))) for k in range(60)] + [(None, None)]
    docs, before, plans = spark.createDataFrame(rows, "doc_id long, text string"), held(spark), {}
    keep = context_mixing.materialize
    monkeypatch.setattr(context_mixing, "materialize", lambda df, name, **more: plans.update({name: df._jdf.queryExecution().executedPlan().toString()}) or keep(df, name, **more))
    out = context_mixing.score(docs, F.coalesce("doc_id", F.lit(0)) % 7 == 2)
    assert out.count() == 61 and out.where("score >= 0 or score is null").isEmpty()
    assert {x.rsplit("-", 1)[0] for x in held(spark) - before} == {"scored"}
    assert "keys" in plans["called"] and "keys" not in plans["scored"]
    assert spark.conf.get(common.SHUFFLE_CLEANUP, "false") == "false" and not common._PASSING
