"""The classifier is trained in a task; the driver gets weights only, the same as from rows in plain Python."""

import os

import numpy as np

from graphplace.llm import quality_classifier as q


def test_training_runs_in_a_task(spark, monkeypatch):
    texts = {i: ("fine words stand here " if i % 2 else "### $$ buy now ") * (1 + i % 5) for i in range(60)}
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string").repartition(3)
    labels = spark.createDataFrame([(i, i % 2) for i in texts], "doc_id long, quality int")
    learned = {r["k"] for r in labels.selectExpr("doc_id AS k").where(~q.held_out(q.F.col("k"))).collect()}
    rows = []
    for i in sorted(learned):
        idx, n = np.unique(q.features(texts[i]), return_counts=True)
        rows.append((idx.astype(np.int32), (n / n.sum()).astype(np.float32), i % 2))
    want, bias = q.train(rows)
    driver, plain = os.getpid(), q.train

    def away(rows):
        assert os.getpid() != driver, "trained on the driver"
        return plain(rows)

    monkeypatch.setattr(q, "train", away)
    got = q.fit(docs, labels)
    assert np.array_equal(got[0], want.astype(np.float32)) and got[1] == bias
