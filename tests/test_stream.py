"""Requests stream through a run: what is kept does not grow with the rejected ones; the log equals the serial baseline's."""

import numpy as np
from pyspark.sql import functions as F

from graphplace.plans import engine, simulator
from graphplace.sources import tables


def request(i, arrive, cpu):
    one = np.array([1], np.int64)
    none = np.zeros(0, np.int64)
    return engine.Request(i, arrive, arrive + 2, "medium", one, np.array([True]), one * cpu, one, none, none, none, none)


def test_rejected_requests_are_not_held():
    import weakref

    held, most = weakref.WeakSet(), 0

    def stream():
        nonlocal most
        for i in range(5000):
            r = request(i, i // 1000, 4 if i % 1000 == 0 else 9)
            held.add(r)
            most = max(most, len(held))
            yield r
            del r

    cell = engine.Cell([(1, 8, 99)], [], {}, [])
    rows = [x for kind, found in engine.events(cell, stream(), "1-BF", 5) if kind == "vi_result" for x in found]
    assert len(rows) == 5000 and [r[0] for r in rows if r[4]] == [0, 1000, 2000, 3000, 4000]
    assert most < 12


def test_retries_come_in_order_of_ids():
    cell = engine.Cell([(1, 8, 99)], [], {}, [])
    out = engine.simulate(cell, [request(1, 0, 8), request(3, 0, 8), request(2, 1, 8), request(4, 2, 8)], "1-BF", 4, retry=2)
    # the first leaves at 2; then 2 and 3, rejected before, go before 4
    assert [r[0] for r in out["vi_result"] if r[4]] == [1, 2]


def test_streamed_log_equals_the_baseline(spark, sf):
    g = tables.geo_tree(spark, sf)
    requests = simulator.pack(*tables.order_requests(spark, sf)).where("vi_id % 5 = 0")
    logs = [simulator.simulate(g, requests, ("1-BF", "4-WFBF"), baseline=b).drop("x") for b in (False, True)]
    a, b = (log.where(F.col("kind") != "link_log") for log in logs)
    assert a.count() == b.count() and a.exceptAll(b).count() == 0
