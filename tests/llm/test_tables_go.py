"""The near-duplicate stage removes what it has written on the way; what is read later stays."""

import os

from treematch.llm import common, similar


def held(spark):
    root = f"{common.shared_dir(spark)}/tables".removeprefix("file://")
    return {x.rsplit("-", 1)[0]: x for x in os.listdir(root)} if os.path.isdir(root) else {}


def test_near_duplicates_leave_two_tables(spark):
    text = " ".join(f"w{k}" for k in range(60))
    rows = [(1, text), (2, text + " more"), (3, "other words " * 20), (4, text.replace("w30", "x")), (4, text.replace("w30", "x")), (5, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    before = set(held(spark).values())
    out = similar.keep_first(docs)
    assert {r["doc_id"] for r in out.collect()} == {1, 3, 5}
    assert {x.rsplit("-", 1)[0] for x in set(held(spark).values()) - before} <= {"gone", "twice"}
    assert spark.conf.get(common.SHUFFLE_CLEANUP, "false") == "false" and not common._PASSING


def test_nested_contexts(spark):
    with common.passing_tables(spark):
        with common.passing_tables(spark):
            stays, goes = common.materialize(spark.range(3), "stays", stays=True), common.materialize(spark.range(3), "goes")
            assert goes.count() == 3
        assert stays.count() == 3 and "goes" not in held(spark)
    assert "stays" not in held(spark)
