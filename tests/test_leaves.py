"""Leaves stand at their neighbours: distances and K-Means equal those over all pairs, and no table of all pairs is made for K-Means."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from graphplace.baselines import serial
from graphplace.operators import cluster, paths
from graphplace.sources.model import PropertyGraph


def graph(spark, edges, nodes):
    e = spark.createDataFrame([(i, u, v, w) for i, (u, v, w) in enumerate(edges)], "edge_id long, u long, v long, bw_cap long").coalesce(1)
    return PropertyGraph(spark.createDataFrame([(x,) for x in nodes], "node_id long").coalesce(1), e, {})


#: Hubs with leaves, a link twice, two nodes that have only each other, a node alone.
EDGES = [(1, 2, 4), (2, 3, 1), (1, 3, 9), *[(1, 10 + i, 1 + i) for i in range(4)], *[(3, 20 + i, 2) for i in range(3)], (2, 30, 7), (2, 30, 5), (40, 41, 3)]
NODES = sorted({x for u, v, _ in EDGES for x in (u, v)} | {99})


def all_pairs(weighted):
    d = np.full((len(NODES), len(NODES)), np.inf)
    np.fill_diagonal(d, 0)
    for u, v, w in EDGES:
        i, j = NODES.index(u), NODES.index(v)
        d[i, j] = d[j, i] = min(d[i, j], w if weighted else 1)
    return serial.floyd_warshall(d)


@pytest.mark.parametrize("weighted", [False, True])
def test_distances_with_leaves(spark, weighted):
    d = all_pairs(weighted)
    want = {(NODES[i], NODES[j]): int(d[i, j]) for i, j in zip(*np.nonzero(np.isfinite(d)))}
    g, weight = graph(spark, EDGES, NODES), F.col("bw_cap") if weighted else None
    core, _, some = paths.split_leaves(g, weight)
    assert some and {r["node_id"] for r in core.nodes.collect()} == {1, 2, 3, 40, 99}
    for got in (paths.apsp_squaring(g, weight), paths.apsp_blocked(g, weight=weight)):
        rows = got.collect()
        assert len(rows) == len(want) and {(r["i"], r["j"]): r["d"] for r in rows} == want


def test_a_star_of_many_leaves_has_a_core_of_one(spark):
    g = graph(spark, [(0, i, 1) for i in range(1, 3_001)], range(3_001))
    assert paths.split_leaves(g)[0].nodes.count() == 1 and paths.apsp_squaring(g).count() == 3_001**2


def test_kmeans_with_leaves_equals_all_pairs(spark):
    g, weight = graph(spark, EDGES, NODES), F.col("bw_cap")
    table = paths.apsp_frontier(g, weight)
    for seed in (0, 2):
        want = [sorted(map(tuple, x.collect())) for x in cluster.kmeans_graph(g, 4, seed, table)]
        for how in ("apsp", "sssp"):
            assert [sorted(map(tuple, x.collect())) for x in cluster.kmeans_graph(g, 4, seed, distances=how, weight=weight)] == want
    hops = paths.apsp_frontier(g)
    assert sorted(map(tuple, cluster.kmeans_seeds(g, 3, (0,)).collect())) == sorted(map(tuple, cluster.kmeans_seeds(g, 3, (0,), hops).collect()))


def test_kmeans_on_a_star_keeps_few_distances(spark):
    g = graph(spark, [(0, i, 1) for i in range(1, 3_001)], range(3_001))
    held = cluster.LeafDistances(g).keep()
    assert held.table.count() == 1
    assert cluster.kmeans_graph(g, 3, 0, distances="sssp")[0].count() == 3_001
