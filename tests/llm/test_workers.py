"""Worker processes serve tasks of several operators, so no task leaves much behind."""

import corpus_pipeline


def test_token_ids_leave_no_cache_in_workers(spark):
    docs = spark.createDataFrame([(i, f"word{i} another word of text {i}") for i in range(40)], "doc_id long, text string").coalesce(1)

    def left(batches):
        import pyarrow as pa

        from graphplace.llm import bpe

        rows = sum(b.num_rows for b in batches)
        yield pa.RecordBatch.from_pydict({"n": [sum(len(e.cache) + len(e.pairs) for e in bpe._encoders.values())], "rows": [rows]})

    assert corpus_pipeline.token_ids(spark, docs, "").where("n_tokens > 0").count() == 40
    for _ in range(3):
        assert {r["n"] for r in spark.range(64, numPartitions=8).mapInArrow(left, "n long, rows long").collect()} == {0}
    assert int(spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")) <= 1000
