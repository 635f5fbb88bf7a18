"""Networks beyond DENSE_NODES are clustered by whole columns when their kinds of nodes are few; measures of a network whose servers have no capacity."""

from pyspark.sql import functions as F

from graphplace import measures
from graphplace.operators import cluster
from graphplace.sources import tables


def test_flow_of_a_large_network_cuts_no_column(spark, sf, monkeypatch):
    g = tables.geo_tree(spark, sf)
    want = {r["node"]: r["cluster"] for r in cluster.mcl_dense(g).collect()}

    def cut_columns(*_, **__):
        raise AssertionError("columns are cut")

    monkeypatch.setattr(cluster, "DENSE_NODES", 10)
    monkeypatch.setattr(cluster, "prune", cut_columns)
    got = cluster.ClusterCache(spark).get(g, "mcl")
    assert {r["node"]: r["cluster"] for r in got.collect()} == want


def test_shares_of_no_servers_are_null(spark):
    names = "scenario string, seed int, interval long, used_servers long, servers long, cpu_used long, cpu_cap long, used_links long, links long, bw_used long, bw_cap long"
    log = spark.createDataFrame([("1-BF", 0, 0, 0, 0, 0, 0, 1, 4, 3, 12), ("1-BF", 0, 1, 1, 2, 4, 8, 0, 0, 0, 0)], names)
    spark.conf.set("spark.sql.ansi.enabled", "true")
    try:
        assert [tuple(r) for r in measures.trace(log).orderBy(F.asc_nulls_first("bucket")).collect()] == [("1-BF", 0, None, None), ("1-BF", 0, 11, 50.0)]
        assert [tuple(r) for r in measures.trace(log, "links").orderBy(F.asc_nulls_first("bucket")).collect()] == [("1-BF", 0, None, None), ("1-BF", 0, 6, 25.0)]
        assert [r["active"] for r in measures.fragmentation(log).orderBy("interval").collect()] == [0, 1]
    finally:
        spark.conf.unset("spark.sql.ansi.enabled")
