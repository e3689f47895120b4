"""Languages with few documents are judged by their own band."""

import pytest
from pyspark.sql import functions as F

from treematch.llm import fertility
from treematch.llm.encoding import vocabulary

PIECE = vocabulary("piece_bpe_32k.model")


@pytest.mark.parametrize("few", [3, 16])
def test_few_documents_do_not_fail_by_another_language(spark, few):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet").where("quality = 1").select("doc_id")
    good = docs.join(labels, "doc_id").where("lang = 'es'").orderBy("doc_id").limit(few)
    mixed = docs.where("lang = 'en'").unionByName(good).select("doc_id", "text", "lang")
    judged = fertility.judge(mixed, PIECE).where("lang = 'es' and not base_failed")
    n, kept = judged.agg(F.count("*"), F.count_if("kept")).first()
    assert n == kept >= min(few, 2)
