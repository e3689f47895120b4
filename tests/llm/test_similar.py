"""The near-duplicate stage against every pair's similarity."""

import random

import corpus_pipeline
from treematch.llm import similar, vantage

SCHEMA = "doc_id long, text string"


def edited(words, at):
    return [*words[:at], "changed", *words[at + 1 :]]


def test_stage_links_at_four_fifths(spark):
    rng = random.Random(4)
    rows, far = [], 0
    for k in range(60):
        words = [f"w{rng.randrange(5000)}" for _ in range(60)]
        rows += [(2 * k, " ".join(words)), (2 * k + 1, " ".join(edited(words, 20 + k % 20)))]  # 51 of 61 shingles
        far += (vantage.fingerprint(rows[-1][1], 5) ^ vantage.fingerprint(rows[-2][1], 5)).bit_count() > 4
    words = [f"w{rng.randrange(5000)}" for _ in range(40)]
    rows += [(500, " ".join(words)), (501, " ".join(edited(words, 20)))]  # 31 of 41
    left = sorted(r["doc_id"] for r in corpus_pipeline.near_dedup(spark, spark.createDataFrame(rows, SCHEMA), "").collect())
    assert far > 30 and left == [*range(0, 120, 2), 500, 501]


def test_decisions_belong_to_rows(spark):
    a = [f"a{k}" for k in range(60)]
    b = [f"b{k}" for k in range(60)]
    rows = [(5, " ".join(a)), (9, " ".join(edited(a, 30))), (3, " ".join(b)), (5, " ".join(edited(b, 30))), (3, " ".join(b)), (None, " ".join(edited(a, 25)))]
    df = spark.createDataFrame(rows, SCHEMA).repartition(3)
    assert sorted(map(tuple, similar.keep_first(df).collect())) == sorted([rows[0], rows[2]])
    assert similar.keep_first(df.limit(0)).count() == 0


def test_large_group_and_empty_texts(spark):
    base = [f"w{k}" for k in range(80)]
    rows = [(k, " ".join(edited(base, 79 - k % 4))) for k in range(400)] + [(1000, None), (1001, " "), (1002, "x")]
    assert sorted(r["doc_id"] for r in similar.keep_first(spark.createDataFrame(rows, SCHEMA)).collect()) == [0, 1000, 1002]
