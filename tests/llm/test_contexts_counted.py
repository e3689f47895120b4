"""Single words are asked however small their share of the corpus is; parts follow the number of chunks."""

from collections import Counter

import numpy as np
from pyspark.sql import functions as F

from treematch.llm import context_mixing as cm


def test_parts_follow_chunks():
    assert cm.parts_for(2, 3) == 8 and cm.parts_for(40, 3) == 80
    assert cm.parts_for(8, 333) == 666  # large files: many chunks a task; 16 before, so some 40 chunks' lines a part


def test_a_rare_word_is_asked(spark):
    """``rare`` is one in 90,000 words, and ``then`` always follows it; pairs of words before it are new each time."""
    rng = np.random.default_rng(5)
    filler = [" ".join(f"f{k}" for k in rng.integers(0, 50, 300)) for _ in range(3000)]
    with_rare = [f"u{k} rare then" for k in range(10)]
    rows = [(k, False, t) for k, t in enumerate([*filler, *with_rare])] + [(9_000, True, "new rare then"), (9_001, True, "new rare f1")]
    docs = spark.createDataFrame(rows, "doc_id long, held boolean, text string")
    words = Counter(w for _, _, t in rows for w in t.split())
    assert words["rare"] > cm.LEAST_ASKED and words["rare"] * 40_000 < sum(words.values())
    got = {r["doc_id"]: r["score"] for r in cm.score(docs, F.col("held")).where("held_out").collect()}
    assert got[9_000] > got[9_001]  # "then" is called after "rare"
