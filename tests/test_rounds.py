"""Rounds of proposals go on until every item that fits a host is placed."""

from graphplace.operators import fit


def test_rounds_place_all_that_fits(spark):
    # one item fills a host, so a round of worst-fit places one item; the last item fits nowhere
    items = spark.createDataFrame([(i, 10) for i in range(23)] + [(99, 11)], "item long, demand long").coalesce(1)
    hosts = spark.createDataFrame([(h, 10) for h in range(25)], "host long, free long").coalesce(1)
    got = {r["item"]: r["host"] for r in fit.fit_rounds(items, hosts, "worst").collect()}
    assert got == {**{i: i for i in range(23)}, 99: None}


def test_waves_place_all_that_fits_and_do_not_grow_with_hosts(spark):
    items = spark.createDataFrame([(i, 10) for i in range(230)] + [(999, 11)], "item long, demand long").coalesce(1)
    hosts = spark.createDataFrame([(h, 10) for h in range(250)], "host long, free long").coalesce(1)
    for policy in ("best", "worst"):
        got = {r["item"]: r["host"] for r in fit.fit_waves(items, hosts, policy).collect()}
        assert got[999] is None and len({h for i, h in got.items() if i != 999}) == 230


def test_waves_keep_capacity(spark):
    import random

    rng = random.Random(1)
    its, hs = [(i, rng.randrange(1, 40)) for i in range(300)], [(h, rng.randrange(20, 200)) for h in range(30)]
    got = {r["item"]: r["host"] for r in fit.fit_waves(spark.createDataFrame(its, "item long, demand long").coalesce(2), spark.createDataFrame(hs, "host long, free long").coalesce(1), "worst").collect()}
    left = dict(hs)
    for i, d in its:
        if got[i] is not None:
            left[got[i]] -= d
    assert len(got) == 300 and all(x >= 0 for x in left.values())
    assert all(max(left.values()) < d for i, d in its if got[i] is None)  # what is waiting fits nowhere


def test_whole_requests_or_nothing(spark):
    nodes = spark.createDataFrame([(1, 1, "vm", 5), (1, 2, "vm", 6), (1, 0, "vswitch", 0), (2, 1, "vm", 4), (2, 2, "vm", 9), (3, 1, "vm", 4)], "vi_id long, vnode long, kind string, cpu long").coalesce(1)
    hosts = spark.createDataFrame([(10, "server", 10), (7, "server", 7), (99, "switch", 50)], "host long, kind string, free long").coalesce(1)
    got = {(r["vi_id"], r["vnode"]): r["host"] for r in fit.allocate_nodes(nodes, hosts, "best").collect()}
    # the second request's second machine fits nowhere, so its first one is given back and the third request finds that room
    assert got == {(1, 1): 7, (1, 2): 10, (2, 1): None, (2, 2): None, (3, 1): 10}


def test_scored_choice(spark):
    from pyspark.sql import functions as F

    items = spark.createDataFrame([(1, 4)], "item long, demand long")
    hosts = spark.createDataFrame([(1, 8, 8.0, 3, True), (2, 6, 8.0, 1, False), (3, 5, 8.0, 0, True)], "host long, free long, cap double, hops int, active boolean")
    pick = lambda **w: fit.fit_scored(items, hosts, fit.objective(**w), F.col("demand") <= F.col("free")).first()["host"]
    assert (pick(load=1.0), pick(latency=1.0), pick(energy=1.0)) == (1, 3, 1)


def test_waves_end_soon_when_hosts_are_nearly_full(spark, monkeypatch):
    import random

    rng, cuts, cut = random.Random(2), [], fit.cut
    monkeypatch.setattr(fit, "cut", lambda df: cuts.append(1) or cut(df))
    its, hs = [(i, rng.randrange(1, 51)) for i in range(1200)], [(h, 560) for h in range(40)]
    for rows in (100_000, 30):  # what hosts have left is given away in one cell, then in several
        monkeypatch.setattr(fit, "CELL_ROWS", rows, raising=False)
        cuts.clear()
        got = {r["item"]: r["host"] for r in fit.fit_waves(spark.createDataFrame(its, "item long, demand long").coalesce(2), spark.createDataFrame(hs, "host long, free long").coalesce(1)).collect()}
        left = dict(hs)
        for i, d in its:
            if got[i] is not None:
                left[got[i]] -= d
        assert len(got) == 1200 and all(x >= 0 for x in left.values())
        assert all(max(left.values()) < d for i, d in its if got[i] is None)
        assert len(cuts) <= 20
