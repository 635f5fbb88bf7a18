"""Flow clustering by kinds of nodes against the plain matrix, and on a star whose matrix would have millions of cells."""

import numpy as np
from pyspark.sql import functions as F

from graphplace.baselines import serial
from graphplace.operators import cluster
from graphplace.sources.model import PropertyGraph


def graph(spark, edges, nodes):
    e = spark.createDataFrame([(i, u, v, 1) for i, (u, v) in enumerate(edges)], "edge_id long, u long, v long, bw_cap long").coalesce(1)
    return PropertyGraph(spark.createDataFrame([(x,) for x in nodes], "node_id long").coalesce(1), e, {})


def test_kinds_equal_the_whole_matrix(spark):
    # hubs with equal leaves, a bridge, two nodes with equal links to two others, a node alone
    edges = [(1, 2), (2, 3), *[(1, 10 + i) for i in range(4)], *[(3, 20 + i) for i in range(2)], (2, 30), (4, 5), (4, 6), (7, 5), (7, 6), (3, 4)]
    ids = sorted({x for e in edges for x in e} | {99})
    at = {x: i for i, x in enumerate(ids)}
    m = np.eye(len(ids))
    for u, v in edges:
        m[at[u], at[v]] = m[at[v], at[u]] = 1
    want = {ids[j]: ids[i] for j, i in enumerate(serial.mcl(m / m.sum(0), 2, 1.5))}
    g = graph(spark, edges, ids)
    assert {r["node"]: r["cluster"] for r in cluster.mcl_dense(g, r=1.5).collect()} == want
    assert {r["node"]: r["cluster"] for r in cluster.mcl(g, r=1.5).collect()} == want


def test_star_of_many_leaves_is_two_kinds(spark):
    g = graph(spark, [(0, i) for i in range(1, 4001)], range(4001))
    members, cells = cluster._kinds(g, None)
    assert members.select("kind").distinct().count() == 2 and cells.count() == 4
    assert cluster.mcl_dense(g, r=1.5).agg(F.min("cluster"), F.max("cluster"), F.count("*")).first() == (0, 0, 4001)
