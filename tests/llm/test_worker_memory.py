"""What a worker process keeps from task to task: the vocabulary of the operator at work, not those of stages that are done."""

import pyarrow as pa

from treematch.llm import encoding, fertility, similar
from treematch.llm.common import forget


def test_a_stage_keeps_no_other_vocabulary(spark):
    encode = encoding.byte_encoder(encoding.vocabulary("byte_bpe_50k.json"))
    before = encode("two words")
    assert encoding._pieces.cache_info().currsize == 1
    run = fertility._measure(encoding.vocabulary("piece_bpe_32k.model"))
    batch = pa.RecordBatch.from_arrays([pa.array([1]), pa.array(["two words"]), pa.array(["en"])], ["doc_id", "text", "lang"])
    assert next(run(iter([batch]))).num_rows == 1
    assert encoding._pieces.cache_info().currsize == 0 and fertility._tokens.cache_info().currsize == 1
    assert encode("two words") == before  # one that is in use goes on
    forget()
    assert fertility._tokens.cache_info().currsize == 0


def test_near_duplicates_begin_without_vocabularies(spark, monkeypatch):
    called = []
    monkeypatch.setattr(similar, "forget", lambda *keep: called.append(keep))

    class Docs:
        """Calls what would run in tasks."""

        sparkSession = spark

        def select(self, *columns):
            return self

        def mapInArrow(self, run, schema):
            batch = pa.RecordBatch.from_arrays([pa.array([b"n"]), pa.array([1]), pa.array(["a b c d e f"])], ["node", "doc_id", "text"])
            return list(run(iter([batch])))

    assert similar._signatures(Docs(), 5)[0].num_rows == 1 and called == [()]
