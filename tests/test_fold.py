"""The fold costs an item a search, not a pass over all hosts and all results so far."""

import random
import time

import pytest
from pyspark.sql import functions as F

from graphplace.baselines import serial
from graphplace.operators import fit


@pytest.mark.parametrize("policy", ["best", "worst", "first"])
def test_fold_equals_serial_with_nulls(spark, policy):
    rng = random.Random(5)
    its = [(i, rng.randrange(0, 30)) for i in range(400)]
    hs = [(h, rng.randrange(0, 200)) for h in range(25)]
    items, hosts = spark.createDataFrame([*its, (999, None)], "item long, demand long").coalesce(2), spark.createDataFrame([*hs, (99, None)], "host long, free long").coalesce(2)
    got = {r["item"]: r["host"] for r in fit.fit_fold(items, hosts, policy).collect()}
    assert got == {**dict(zip((i for i, _ in its), serial.fit([d for _, d in its], dict(hs), policy))), 999: None}


def test_fold_of_many_items_in_seconds():
    # before, results so far were copied for each item
    fold, begin = fit._Fold([1_000_000] * 500, "best"), time.perf_counter()
    assert all(fold.take(1 + i % 50) >= 0 for i in range(200_000)) and time.perf_counter() - begin < 20


def test_rejected_requests_give_back(spark):
    rng = random.Random(6)
    reqs = {v: [rng.randrange(1, 9) for _ in range(rng.randrange(1, 6))] for v in range(60)}
    free = {h: rng.randrange(5, 40) for h in range(9)}
    rows = [(v, k, "vm", c, v % 2) for v, cs in reqs.items() for k, c in enumerate(cs)]
    nodes = spark.createDataFrame(rows, "vi_id long, vnode long, kind string, cpu long, cell long").coalesce(2)
    hosts = spark.createDataFrame([(h, "server", f, h % 2) for h, f in free.items()], "host long, kind string, free long, cell long").coalesce(2)
    for policy in ("best", "worst"):
        want = {}
        for cell in (0, 1):
            left = {h: f for h, f in free.items() if h % 2 == cell}
            for v in range(cell, 60, 2):
                trial = dict(left)
                got = serial.fit(reqs[v], trial, policy)
                left = left if None in got else trial
                want |= {(v, k): None if None in got else h for k, h in enumerate(got)}
        assert {(r["vi_id"], r["vnode"]): r["host"] for r in fit.allocate_nodes(nodes.where(F.col("kind") == "vm"), hosts, policy, cell="cell").collect()} == want
