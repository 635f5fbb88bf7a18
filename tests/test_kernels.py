"""Kernels against worked examples, closed forms and serial baselines."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from graphplace.baselines import serial
from graphplace.operators import cluster, csr, fit, paths, rank
from graphplace.sources import tables, topologies
from graphplace.sources.model import PropertyGraph


def small(spark, edges):
    ids = sorted({x for u, v, _ in edges for x in (u, v)})
    nodes = spark.createDataFrame([(i, "server", "s", 10, 100, "a") for i in ids], "node_id long, kind string, tier string, cpu_cap long, mem_cap long, label string")
    return PropertyGraph(nodes, spark.createDataFrame([(i, u, v, w) for i, (u, v, w) in enumerate(edges)], "edge_id long, u long, v long, bw_cap long"))


@pytest.fixture(scope="module")
def diamond(spark):
    return small(spark, [(1, 2, 1), (1, 3, 1), (2, 4, 1), (3, 4, 1)])


def test_diamond_has_two_shortest_paths(spark, diamond):
    dist = paths.sssp_many(diamond, spark.createDataFrame([(1,)], "source long"))
    row = {r["node"]: r for r in paths.all_preds(diamond, dist).collect()}
    assert row[4]["dist"] == 2 and row[4]["preds"] == [2, 3] and row[4]["n_paths"] == 2
    assert {r["node"]: r["path"] for r in paths.extract_path(paths.all_preds(diamond, dist)).collect()}[4] == [1, 2, 4]


def test_weighted_distances(spark):
    g = small(spark, [(1, 2, 1), (2, 3, 1), (1, 3, 5), (3, 4, 1)])
    assert {r["node"]: r["dist"] for r in paths.sssp(g, 1, weight=F.col("bw_cap")).collect()} == {1: 0, 2: 1, 3: 2, 4: 3}


def test_unreached_nodes_have_no_row(spark):
    g = small(spark, [(1, 2, 1), (3, 4, 1)])
    assert {r["node"] for r in paths.sssp(g, 1).collect()} == {1, 2}


def test_all_pairs_agree_with_serial(spark):
    g = topologies.recursive_cells(spark, 2, 2)
    n = g.nodes.count()
    d = np.full((n, n), np.inf)
    np.fill_diagonal(d, 0)
    for r in g.edges.collect():
        d[r["u"], r["v"]] = d[r["v"], r["u"]] = 1
    want = serial.floyd_warshall(d)
    assert (serial.kleene(d, 4) == want).all()
    for how in (paths.apsp_squaring(g), paths.apsp_frontier(g), paths.apsp_kleene(g, 16), paths.apsp_blocked(g, 32)):
        got = np.full((n, n), np.inf)
        for r in how.collect():
            got[r["i"], r["j"]] = r["d"]
        assert (got == want).all()


@pytest.mark.parametrize("make,sizes", [(lambda s: topologies.pod_clos(s, 48), (27_648, 30_528, 82_944)), (lambda s: topologies.cube_modular(s, 7, 4), (16_807, 28_812, 84_035)), (lambda s: topologies.recursive_cells(s, 11, 2), (17_556, 19_152, 35_112)), (lambda s: topologies.pod_clos(s, 40), (16_000, 18_000, 48_000))])
def test_published_sizes(spark, make, sizes):
    g = make(spark)
    assert (g.nodes.where("kind = 'server'").count(), g.nodes.count(), g.edges.count()) == sizes
    assert set(g.validate().first()) == {0}


def test_pod_clos_distances_and_path_counts(spark):
    g = topologies.pod_clos(spark, 4)
    rows = paths.all_preds(g, paths.sssp_many(g, spark.createDataFrame([(0,)], "source long"))).where("node = 15").collect()
    assert rows[0]["dist"] == 6 and rows[0]["n_paths"] == 4


@pytest.mark.parametrize("n,k", [(3, 1), (3, 2)])
def test_cube_longest_distance(spark, n, k):
    g = topologies.cube_modular(spark, n, k)
    servers = g.nodes.where("kind = 'server'").select(F.col("node_id").alias("source"))
    far = paths.sssp_many(g, servers).join(servers.withColumnRenamed("source", "node"), "node").agg(F.max("dist")).first()[0]
    assert far == 2 * (k + 1)


def test_csr_invariants(spark, diamond):
    c = csr.build_csr(diamond)
    r = csr.check_csr(c, diamond).first()
    assert (r["so_entries"], r["slots"], r["last_offset"], r["edges_not_twice"]) == (5, 8, 8, 0)


def test_pagerank_equals_serial_and_sums_to_one(spark):
    g = topologies.pod_clos(spark, 4)
    arcs = [(r["src"], r["dst"]) for r in g.arcs().collect()]
    want = serial.pagerank(g.nodes.count(), arcs, rounds=8)
    got = {r["node"]: r["score"] for r in rank.pagerank(g, rounds=8).collect()}
    assert abs(sum(got.values()) - 1) < 1e-9 and max(abs(got[i] - want[i]) for i in got) < 1e-12


def test_local_capacity_equals_serial(spark, diamond):
    want = serial.local_capacity(dict.fromkeys((1, 2, 3, 4), 10), [(1, 2, 1), (1, 3, 1), (2, 4, 1), (3, 4, 1)])
    assert {r["node"]: r["score"] for r in rank.local_capacity(diamond).collect()} == want


@pytest.mark.parametrize("policy,want", [("best", [7, 10, 10]), ("worst", [10, 7, 10])])
def test_two_hosts(spark, policy, want):
    # hosts named by their free capacity: 5, 6 and 4 fit under both policies, in different places
    items = spark.createDataFrame([(1, 5), (2, 6), (3, 4)], "item long, demand long")
    hosts = spark.createDataFrame([(10, 10), (7, 7)], "host long, free long")
    got = {r["item"]: r["host"] for r in fit.fit_fold(items, hosts, policy).collect()}
    assert [got[i] for i in (1, 2, 3)] == want
    assert serial.fit([5, 6, 4], {10: 10, 7: 7}, policy) == want
    assert list(fit.fit_step([(1, 5), (2, 6), (3, 4)], hosts, policy).values()) == want


def test_fit_modes_agree(spark):
    rng = np.random.default_rng(3)
    its = [(i, int(x)) for i, x in enumerate(rng.integers(1, 40, 60), 1)]
    hs = [(i, int(x)) for i, x in enumerate(rng.integers(20, 120, 12), 1)]
    items, hosts = spark.createDataFrame(its, "item long, demand long"), spark.createDataFrame(hs, "host long, free long")
    for policy in ("best", "worst"):
        want = serial.fit([d for _, d in its], dict(hs), policy)
        fold = {r["item"]: r["host"] for r in fit.fit_fold(items, hosts, policy).collect()}
        cells = {r["item"]: r["host"] for r in fit.fit_cells(items.withColumn("cell", F.lit(0)), hosts.withColumn("cell", F.lit(0)), policy).collect()}
        assert [fold[i] for i, _ in its] == want == [cells[i] for i, _ in its]
        assert (serial.best_fit_sorted if policy == "best" else serial.worst_fit_heap)([d for _, d in its], dict(hs)) == want
        one, two = fit.fit_isolated(items, hosts, policy), fit.fit_isolated_sorted(items, hosts, policy, width=16)
        assert {tuple(r) for r in one.collect()} == {tuple(r) for r in two.collect()}
    rounds = {r["item"]: r["host"] for r in fit.fit_rounds(items, hosts).collect()}
    used = {}
    for i, d in its:
        if rounds[i] is not None:
            used[rounds[i]] = used.get(rounds[i], 0) + d
    assert all(u <= dict(hs)[h] for h, u in used.items()) and used


def test_exhaustive_bounds_the_greedy_fits():
    rng = np.random.default_rng(5)
    for _ in range(20):
        d, free = [int(x) for x in rng.integers(1, 20, 7)], {i: int(x) for i, x in enumerate(rng.integers(5, 30, 4))}
        best = serial.exhaustive(d, free)
        for policy in ("best", "worst", "first", "random"):
            assert sum(h is not None for h in serial.fit(d, dict(free), policy)) <= best


def test_two_triangles_by_flow(spark):
    g = small(spark, [(1, 2, 1), (1, 3, 1), (2, 3, 1), (3, 4, 1), (4, 5, 1), (4, 6, 1), (5, 6, 1)])
    for r in (1.5, 2.0):
        got = {x["node"]: x["cluster"] for x in cluster.mcl(g, r=r).collect()}
        assert got[1] == got[2] == got[3] != got[4] == got[5] == got[6]


def test_stochastic_columns_sum_to_one(spark, sf):
    m = cluster.inflate(cluster.expand(cluster.stochastic(tables.geo_tree(spark, sf))), 2)
    assert m.groupBy("j").agg(F.sum("v").alias("s")).where("abs(s - 1) > 1e-9").count() == 0


def test_kmeans_equals_serial(spark, sf):
    g = tables.geo_tree(spark, sf)
    ids = sorted(r["node_id"] for r in g.nodes.collect())
    at = {n: i for i, n in enumerate(ids)}
    d = np.full((len(ids), len(ids)), np.inf)
    np.fill_diagonal(d, 0)
    for r in g.edges.collect():
        d[at[r["u"]], at[r["v"]]] = d[at[r["v"]], at[r["u"]]] = 1
    start = [at[r["center"]] for r in cluster.first_centres(g.nodes.select(F.col("node_id").alias("node")), 4).orderBy("cluster").collect()]
    near, _ = serial.kmeans_graph(serial.floyd_warshall(d), start)
    got = {r["node"]: r["cluster"] for r in cluster.kmeans_graph(g, 4)[0].collect()}
    assert [got[n] for n in ids] == near.tolist()


def test_contract_keeps_capacity(spark):
    g = topologies.pod_clos(spark, 4)
    a = g.nodes.select(F.col("node_id").alias("node"), F.xxhash64("label").alias("cluster"))
    c = cluster.contract(g, a)
    assert c.nodes.agg(F.sum("cpu_cap")).first()[0] == g.nodes.agg(F.sum("cpu_cap")).first()[0]
    m = a.select(F.lit(1).cast("long").alias("vi_id"), F.col("node").alias("vnode"), "cluster")
    assert cluster.expand_candidates(m, a).where("vnode = host").count() == g.nodes.count()
