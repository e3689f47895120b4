"""Stages decide by row: ids that repeat with unrelated texts, null ids, repeated rows."""

import random
from collections import Counter

import pytest
from pyspark.sql import functions as F

from treematch.llm import apportion, content_sort, fertility, similar, vantage
from treematch.llm.common import join_lines
from treematch.llm.encoding import vocabulary

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
PIECE = vocabulary("piece_bpe_32k.model")


def prose(seed, n=60):
    rng = random.Random(seed)
    common = "the of and to in a is that it for was on are with as at be this have from or by one had not but what all were when".split()
    return " ".join(rng.choice(common) + ("" if rng.random() < 0.6 else rng.choice(["ing", "er", "s"])) for _ in range(n)) + "."


@pytest.fixture(scope="module")
def table(spark):
    a, b, c = prose(1), prose(2), prose(3)
    rows = [(3, a), (5, a), (5, b), (5, b), (7, "two words"), (7, c), (None, "one"), (None, prose(4)), (None, prose(4)), (8, None), (9, "")]
    return [(i, t, "en", "s", len(t or "")) for i, t in rows]


def texts(df):
    return Counter((r["doc_id"], r["text"]) for r in df.collect())


def test_quality_rules_judge_rows(spark, table):
    df = spark.createDataFrame(table, SCHEMA).repartition(3)
    got = texts(fertility.keep_good(df, PIECE))
    judged = fertility.judge(df, PIECE).where("kept").count()
    assert got == Counter((i, t) for i, t, *_ in table if t and len(t.split()) >= 20) and judged == got.total()


def test_exact_duplicates_stay_once_a_text(spark, table):
    df = spark.createDataFrame(table, SCHEMA).repartition(3)
    got = texts(content_sort.drop_duplicates(df))
    best = {}
    for i, t, *_ in table:
        key = (t or "").lower()
        best[key] = max(best.get(key, -1), -1 if i is None else i)
    assert Counter((i, (t or "").lower()) for i, t in got.elements()) == Counter((None if i < 0 else i, t) for t, i in best.items())


@pytest.mark.parametrize("keep", [vantage.keep_first, similar.keep_first])
def test_near_duplicates_lose_no_text(spark, table, keep):
    df = spark.createDataFrame(table, SCHEMA).repartition(3)
    got = texts(keep(df))
    least = {}
    for i, t, *_ in table:
        key = t or ""
        least[key] = min(least.get(key, 1 << 40), 1 << 40 if i is None else i)
    assert Counter((i, t or "") for i, t in got.elements()) == Counter((None if i == 1 << 40 else i, t) for t, i in least.items())


@pytest.mark.parametrize("doc_id", [4, None])
def test_mix_of_one_id(spark, doc_id):
    rows = [(doc_id, " ".join(f"w{k}x{j}" for j in range(10)), "en", "s", 0) for k in range(200)]
    df = spark.createDataFrame(rows, SCHEMA).repartition(4)
    assert apportion.mix(df).agg(F.sum("taken")).first()[0] == 2000
    out = [r["text"].split() for r in apportion.apply_mix(df).collect()]
    assert Counter(w for t in out for w in t) == Counter(w for _, t, *_ in rows for w in t.split())


def test_neighbours_find_all_duplicates(spark):
    rng = random.Random(5)
    rows = [(k, f"Text {rng.randrange(400)} " * 3) for k in range(1000)] + [(k, "the same of all") for k in range(1000, 1400)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    runs = content_sort._runs(df, []).cache()
    groups = Counter(t.lower() for _, t in rows)
    hot = {t for t, n in groups.items() if n > content_sort.LEAST_HOT}
    by_run = Counter()
    for r in runs.collect():
        assert (r["__tm_hot"] is not None) == (r["__tm_norm"] in hot)
        by_run[r["__tm_norm"]] += r["__tm_rn"] > 1
    # Neighbours settle every copy of texts that are not hot, and all but one row a salt of the others.
    assert all(by_run[t] == n - 1 for t, n in groups.items() if t not in hot)
    assert all(by_run[t] >= n - 1 - n // content_sort.LEAST_HOT - 1 for t, n in groups.items() if t in hot)
    marked = content_sort.mark_duplicates(df).collect()
    last = {}
    for k, t in rows:
        last[t.lower()] = max(last.get(t.lower(), 0), k)
    assert sorted((r["doc_id"], r["keep_id"], r["group_size"], r["kept"]) for r in marked) == sorted((k, last[t.lower()], groups[t.lower()], last[t.lower()] == k) for k, t in rows)


def test_hot_lines_are_broadcast(spark):
    rows = spark.range(6000).select(F.when(F.col("id") % 3 == 0, F.lit(1)).otherwise(F.col("id")).alias("k"), F.col("id").alias("v"))
    lines = rows.groupBy("k").agg(F.max("v").alias("m"), F.count(F.lit(1)).alias("__tm_rows"))
    plan = join_lines(rows, lines, "k", 6000)
    assert "BroadcastHashJoin" in plan._jdf.queryExecution().executedPlan().toString()
    got = plan
    assert got.columns == ["k", "v", "m"] and got.count() == 6000
    assert got.where("k = 1").select("m").distinct().first()[0] == 5997


def test_one_id_lies_in_several_ranges(spark):
    from treematch.llm import addressable

    rows = [(None if k % 3 else 5, f"text {k}") for k in range(3000)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    path = f"{addressable.shared_dir(spark)}/ranges-{random.randrange(1 << 60)}"
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")  # so little data would be one range
    try:
        addressable.write_tokens(df, path, vocabulary("word_bpe_49k.json"))
    finally:
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
    blocks = spark.read.parquet(path)
    assert blocks.select("part").distinct().count() > 2
    got = addressable.read_tokens(spark, path).orderBy("start").collect()
    assert len(got) == 3000 and [r["doc_id"] for r in got] == [None] * 2000 + [5] * 1000
