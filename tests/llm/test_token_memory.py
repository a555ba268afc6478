"""Token output: memory beside the results does not follow the size of a batch or of a text."""

import tracemalloc

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from encplan.llm import tokens
from encplan.llm.queries import tokenizer_path


def test_arrays_of_an_encoded_text_are_bounded():
    encoder = tokens.PieceEncoder(tokenizer_path())
    text = b" ".join(b"w%d" % (i * 7919 % 3000) for i in range(400_000))
    want = encoder.encode([text[: 1 << 16]])[0]
    tracemalloc.start()
    ids, counts = encoder.encode([text, text[: 1 << 16]])
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert np.array_equal(ids[counts[0] :], want)
    assert peak < 40 << 20


def test_the_writer_is_handed_few_rows_at_once(spark, monkeypatch):
    key, schema = "spark.sql.execution.arrow.maxRecordsPerBatch", tokens._SHARD

    def counted(*_):
        def run(it):
            for b in it:
                yield pa.RecordBatch.from_pylist([{"first_id": 0, "part": 0, "n_docs": b.num_rows, "n_tokens": 0, "data": b""}], schema=schema)

        return run

    monkeypatch.setattr(tokens, "_encoder", counted)
    before = spark.conf.get(key)
    docs = spark.range(9000).select(F.col("id").alias("doc_id"), F.lit("a").alias("text"))
    most, total = tokens.write_shards(docs, tokenizer_path()).agg(F.max("n_docs"), F.sum("n_docs")).first()
    assert total == 9000 and most <= 1024
    assert spark.conf.get(key) == before
