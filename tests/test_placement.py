"""Placement validity, the simulator's books, stand-in figures, streaming and the registry."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from graphplace import measures
from graphplace.baselines import serial
from graphplace.operators import cluster
from graphplace.plans import engine, pipeline, simulator
from graphplace.plans.iterate import cut
from graphplace.queries import graph
from graphplace.sources import tables, topologies


@pytest.fixture(scope="module")
def log(spark, sf):
    return graph.run_log(spark, sf)


def test_thin_link_rejects_and_restores():
    net = serial.Network({1: 4, 2: 4}, {1: 64, 2: 64}, {7: (1, 2, 20)}, [])
    where, _, reason = serial.place(net, [(0, "vm", 4, 4), (1, "vm", 4, 4)], [(0, 0, 1, 30)], "1-BF")
    assert where is None and reason == "link"
    assert net.free == {1: 4, 2: 4} and net.bw == {7: 20}
    cell = engine.Cell([(1, 4, 64), (2, 4, 64)], [(7, 1, 2, 20)], {}, [])
    r = request([(0, 4), (1, 4)], [(0, 1, 30)])
    assert engine.place(cell, r, "1-BF") == (None, None, "link")
    assert cell.free.tolist() == [4, 4] and cell.room.tolist() == [64, 64] and cell.net.left.tolist() == [20]


def request(vms, links, group=()):
    a = lambda xs: np.array(list(xs), np.int64)
    return engine.Request(1, 0, 9, "medium", a(v for v, _ in vms), np.ones(len(vms), bool), a(c for _, c in vms), a(4 for _ in vms), a(range(len(links))), a(u for u, _, _ in links), a(v for _, v, _ in links), a(w for *_, w in links), a(group))


def test_paths_by_ids_and_by_width():
    # 1-2-4 and 1-3-4 are as short; the second is wider
    ids, edges = np.arange(1, 5), [(1, 2, 10), (1, 3, 50), (2, 4, 50), (3, 4, 40)]
    net = engine.Fabric(ids, *(np.array(x) for x in zip(*edges)))
    assert net.path(0, 3, 5) == [0, 2] and net.path(0, 3, 5, "widest") == [1, 3]
    assert net.path(0, 3, 20) == [1, 3] and net.path(0, 3, 60) is None and net.path(2, 2, 99) == []
    # a dead end on the way that ids prefer: the walk is given up and the search finds the other path
    net = engine.Fabric(np.arange(6), np.array([0, 0, 1, 2, 3, 4]), np.array([1, 2, 3, 4, 5, 5]), np.array([9, 9, 9, 9, 1, 9]))
    assert net.path(0, 5, 5) == [1, 3, 5]


def test_paths_equal_the_serial_search():
    rng = np.random.default_rng(4)
    for _ in range(20):
        n = 14
        pairs = sorted({tuple(sorted(rng.choice(n, 2, False).tolist())) for _ in range(30)})
        cap = rng.integers(1, 9, len(pairs)).tolist()
        net = engine.Fabric(np.arange(n), np.array([a for a, _ in pairs]), np.array([b for _, b in pairs]), np.array(cap))
        plain = serial.Network({}, {}, {i: (a, b, w) for i, ((a, b), w) in enumerate(zip(pairs, cap))}, [])
        for _ in range(40):
            a, b, need = (int(x) for x in (*rng.choice(n, 2, False), rng.integers(1, 9)))
            assert net.path(a, b, need) == plain.path(a, b, need)


def test_groups_of_strategy_three_share_a_host():
    cell = engine.Cell([(1, 8, 64), (2, 6, 64)], [(7, 1, 2, 20)], {}, [])
    hosts, _, reason = engine.place(cell, request([(0, 2), (1, 2), (2, 6)], [(0, 1, 5), (1, 2, 5)], [3, 3, 1]), "3-BF")
    assert reason == "" and cell.ids[hosts].tolist() == [1, 1, 2] or cell.ids[hosts].tolist() == [2, 2, 1]
    assert engine.place(cell, request([(0, 6), (1, 6)], [(0, 1, 5)], [0, 0]), "3-WF")[2] == "node"


def test_coarse_paths_of_strategy_four():
    # two clusters, a thin link between them: groups of one request cannot be split over it
    nodes, edges = [(1, 4, 64), (2, 4, 64)], [(7, 1, 2, 20)]
    r = request([(0, 4), (1, 4)], [(0, 1, 30)], [0, 1])
    cell = engine.Cell(nodes, edges, {1: 10, 2: 20}, [])
    assert engine.place(cell, r, "4-BFWF")[2] == "coarse" and cell.free.tolist() == [4, 4]
    net = serial.Network({1: 4, 2: 4}, {1: 64, 2: 64}, {7: (1, 2, 20)}, [], {1: 10, 2: 20})
    assert serial.place(net, [(0, "vm", 4, 4), (1, "vm", 4, 4)], [(0, 0, 1, 30)], "4-BFWF", {0: 0, 1: 1})[2] == "coarse"


ACCEPTED = {"1-BF": 1103, "1-WF": 1123}
ACCEPTED_01 = {"1-BF": 2189, "1-WF": 2295, "2-BFWF": 2186, "2-WFBF": 2305, "3-BF": 2345, "3-WF": 2390, "4-BFWF": 2226, "4-WFBF": 2431}


def test_stand_in_acceptance_of_all_variants(spark):
    """All eight figures, with the network clustered by flow, whose clusters are the nations."""
    d = "/root/testdata/sf0.01"
    got = {r["scenario"]: r["n_accepted"] for r in measures.acceptance(simulator.vi_result(graph.run_log(spark, d))).collect()}
    assert got == ACCEPTED_01
    g = tables.geo_tree(spark, d)
    planted = g.nodes.where("kind = 'server'").select(F.col("node_id").alias("node"), "label")
    assert measures.agreement(cluster.cluster_once(g), planted).first()["adjusted_rand"] == 1.0


def test_engine_equals_the_serial_baseline_on_generated_networks(spark):
    requests = cut(simulator.pack(*topologies.tree_requests(spark, 6, 5)))
    for g in (topologies.pod_clos(spark, 4), topologies.cube_modular(spark, 3, 2), topologies.recursive_cells(spark, 3, 2)):
        a = g.nodes.select(F.col("node_id").alias("node"), F.pmod("node_id", F.lit(3)).alias("cluster"))
        one, two = simulator.simulate(g, requests, assign=a), simulator.simulate(g, requests, assign=a, baseline=True)
        for read in (simulator.link_map, simulator.node_map, simulator.interval_log, simulator.link_log, lambda x: simulator.vi_result(x).drop("ms")):
            assert read(one).exceptAll(read(two)).count() == 0 == read(two).exceptAll(read(one)).count()


def test_measures_from_maps_equal_the_log(log, spark, sf):
    meta, nodes, edges = tables.order_requests(spark, sf)
    g = tables.geo_tree(spark, sf)
    results = simulator.vi_result(log)
    got, links = measures.load_from_maps(results, meta, simulator.node_map(log), nodes, simulator.link_map(log), edges, g.nodes, g.edges)
    want = simulator.interval_log(log).select(got.columns)
    assert got.select([F.col(c).cast("string") for c in got.columns]).exceptAll(want.select([F.col(c).cast("string") for c in want.columns])).count() == 0
    assert links.where("bw_used > 0").select("scenario", "interval", "edge_id", "bw_used").exceptAll(simulator.link_log(log).select("scenario", "interval", "edge_id", "bw_used")).count() == 0


def test_batch_pipeline_keeps_capacities_and_ends(spark, sf):
    g = tables.geo_tree(spark, sf)
    nation = g.nodes.select(F.col("node_id").alias("node"), F.expr("CASE WHEN tier = 'core' THEN node_id ELSE 100 + CAST(label AS BIGINT) END").alias("cluster"))
    packed = cut(simulator.pack(*tables.order_requests(spark, sf)).where("vi_id < 120"))
    for variant in ("1-WF", "4-WFBF"):
        b = pipeline.strategy(variant)(g, packed, nation)
        ok = b.results().where("accepted").select("vi_id")
        assert ok.count() > 0
        need = b.vnodes().groupBy("vi_id").agg(F.count("*").alias("n"))
        placed = b.node_map.groupBy("vi_id").agg(F.count("*").alias("m"), F.count_distinct("vnode").alias("v"))
        assert ok.join(need, "vi_id").join(placed, "vi_id", "left").where("m IS NULL OR m <> n OR v <> n").count() == 0
        load = b.node_map.join(b.vnodes().select("vi_id", "vnode", "cpu"), ["vi_id", "vnode"]).groupBy("host").agg(F.sum("cpu").alias("used"))
        assert load.join(g.nodes.withColumnRenamed("node_id", "host"), "host").where("used > cpu_cap").count() == 0
        used = b.link_map.join(b.vedges().select("vi_id", "vedge", "bw"), ["vi_id", "vedge"]).groupBy("edge_id").agg(F.sum("bw").alias("used"))
        assert used.join(g.edges, "edge_id").where("used > bw_cap").count() == 0


def test_stand_in_acceptance(log):
    got = {r["scenario"]: r["n_accepted"] for r in measures.acceptance(simulator.vi_result(log)).collect()}
    assert {k: got[k] for k in ACCEPTED} == ACCEPTED


def test_accepted_requests_are_whole(log, spark, sf):
    _, nodes, _ = tables.order_requests(spark, sf)
    need = nodes.groupBy("vi_id").agg(F.count("*").alias("n"))
    placed = simulator.node_map(log).groupBy("scenario", "vi_id").agg(F.count("*").alias("m"), F.count_distinct("vnode").alias("v"))
    ok = simulator.vi_result(log).where("accepted").join(need, "vi_id").join(placed, ["scenario", "vi_id"], "left")
    assert ok.where("m IS NULL OR m <> n OR v <> n").count() == 0


def test_capacity_is_never_exceeded(log):
    assert simulator.link_log(log).where("bw_used < 0 OR bw_used > bw_cap").count() == 0
    assert simulator.interval_log(log).where("cpu_used > cpu_cap OR used_servers > servers").count() == 0


def test_load_from_the_maps_equals_the_log(log, spark, sf):
    meta, nodes, _ = tables.order_requests(spark, sf)
    live = simulator.vi_result(log).where("accepted").join(meta.select("vi_id", "depart"), "vi_id").join(nodes.groupBy("vi_id").agg(F.sum("cpu").alias("cpu")), "vi_id")
    t = 50
    want = {r["scenario"]: r["c"] for r in live.where((F.col("arrive") <= t) & (F.col("depart") > t)).groupBy("scenario").agg(F.sum("cpu").alias("c")).collect()}
    got = {r["scenario"]: r["vcpus"] for r in simulator.interval_log(log).where(F.col("interval") == t).collect()}
    assert got == want


def test_same_seed_same_result_whatever_the_partitions(spark, sf, log):
    spark.conf.set("spark.sql.shuffle.partitions", "3")
    again = simulator.simulate(tables.geo_tree(spark, sf), cut(simulator.pack(*tables.order_requests(spark, sf))), ("2-WFBF",))
    spark.conf.set("spark.sql.shuffle.partitions", "8")
    a = simulator.vi_result(log).where("scenario = '2-WFBF'").select("vi_id", "accepted")
    assert a.exceptAll(simulator.vi_result(again).select("vi_id", "accepted")).count() == 0


def test_generated_scenarios_run(spark):
    requests = cut(simulator.pack(*topologies.tree_requests(spark, 12, 1)))
    for g in (topologies.pod_clos(spark, 8), topologies.cube_modular(spark, 5, 2), topologies.recursive_cells(spark, 3, 2)):
        a = g.nodes.select(F.col("node_id").alias("node"), F.pmod("node_id", F.lit(4)).alias("cluster"))
        rows = measures.acceptance(simulator.vi_result(simulator.simulate(g, requests, assign=a))).collect()
        assert len(rows) == 8 and all(r["submitted"] == 12 for r in rows)


def test_tree_sizes_are_in_range(spark):
    _, nodes, edges = topologies.tree_requests(spark, 50, 2)
    for r in nodes.groupBy("vi_id").agg(F.count("*").alias("n"), F.count_if(F.col("kind") == "vm").alias("vms")).collect():
        assert (r["n"], r["vms"]) in {(1 + f + f * f + f**3, f**3) for f in (4, 5, 6, 7)}
    assert edges.join(nodes, (edges["vi_id"] == nodes["vi_id"]) & (edges["vu"] == nodes["vnode"])).where("kind = 'vm'").count() == 0


def test_scan_is_pruned(spark, sf):
    from graphplace.queries.relational import QUERIES

    plan = QUERIES["scan_parquet_pruned"](spark, sf)._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(l_orderkey)" in plan and "l_extendedprice" not in plan.split("ReadSchema")[1]


def test_admission_stream_keeps_capacity(spark, sf):
    from graphplace.queries.streams import QUERIES

    rows = QUERIES["st_admission"](spark, sf)
    assert rows.count() > 0 and rows.where("free < 0 OR free > 100").count() == 0


def test_admission_with_timers_equals_the_batch_twin(spark, sf):
    from graphplace.queries.streams import QUERIES

    a, b = (QUERIES[n](spark, sf).select("event_id", "accepted", "free") for n in ("st_admission_timers", "st_admission_batch"))
    assert a.count() > 0 and a.exceptAll(b).count() == 0 == b.exceptAll(a).count()
    assert b.where("NOT accepted").count() > 0


def test_late_rows_are_left_out(spark, sf):
    from graphplace.queries.streams import QUERIES

    days = {r["day"]: r["n"] for r in QUERIES["st_late_data"](spark, sf).collect()}
    every = {r["day"]: r["n"] for r in tables.table(spark, sf, "events").groupBy(F.date_format("ts", "yyyy-MM-dd").alias("day")).agg(F.count("*").alias("n")).collect()}
    assert all(n <= every[d] for d, n in days.items()) and sum(days.values()) < sum(every.values())


def test_registry_matches_duckdb(spark, sf):
    """A cross-section of registered queries against their SQL; compare.py runs all of them."""
    import duckdb

    from compare import normal
    from graphplace.queries import ORACLE_SQL, QUERIES

    con = duckdb.connect()
    for t in tables.TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    for name in ("csr_geo", "fit_best_fold", "fit_worst_fold", "sssp_many", "apsp_kleene", "kmeans_geo", "mcl_inflate", "pagerank_trade_r10", "join_asof_version", "agg_rollup_geo", "st_session_life"):
        assert normal(QUERIES[name](spark, sf).toPandas()) == normal(con.sql(ORACLE_SQL[name]).df()), name
