"""Ranking of nodes and edges: PageRank by power iteration, and local resource capacity."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphplace.plans.iterate import cut, until_fixpoint
from graphplace.sources.model import PropertyGraph


def pagerank(g: PropertyGraph, damping: float = 0.85, rounds: int | None = None, tol: float = 1e-9, max_iter: int = 50, node_metric: Column | None = None, edge_metric: Column | None = None, dangling: str = "uniform") -> DataFrame:
    """(node, score). node_metric biases the jump, edge_metric the steps; rounds fixes the number of rounds.

    Arcs carry their transition share, so a round is one join on the source and one sum by target; scalars of a
    round (loose mass) are one small aggregate joined back by broadcast, being a single row."""
    metric = node_metric if node_metric is not None else F.lit(1.0)
    nodes = g.nodes.select(F.col("node_id").alias("node"), metric.cast("double").alias("m"))
    total = nodes.agg(F.sum("m")).first()[0] or 1.0
    nodes = nodes.select("node", (F.col("m") / total).alias("jump"))
    arcs = g.arcs().select("src", "dst", (edge_metric if edge_metric is not None else F.lit(1.0)).cast("double").alias("w"))
    out = arcs.groupBy("src").agg(F.sum("w").alias("all"))
    arcs = cut(arcs.join(out, "src").select("src", "dst", (F.col("w") / F.col("all")).alias("p")))
    nodes = cut(nodes.join(out.select(F.col("src").alias("node"), F.lit(True).alias("leads")), "node", "left").select("node", "jump", F.coalesce("leads", F.lit(False)).alias("leads")))

    def step(rank: DataFrame) -> DataFrame:
        pushed = rank.join(arcs, rank["node"] == arcs["src"]).groupBy(F.col("dst").alias("node")).agg(F.sum(F.col("score") * F.col("p")).alias("got"))
        base = nodes.join(pushed, "node", "left")
        loose = rank.where(~F.col("leads")).agg(F.coalesce(F.sum("score"), F.lit(0.0)).alias("loose")) if dangling == "uniform" else rank.agg(F.lit(0.0).alias("loose"))
        both = base.crossJoin(F.broadcast(loose))  # one row
        return both.select("node", "jump", "leads", ((1 - damping) * F.col("jump") + damping * (F.coalesce("got", F.lit(0.0)) + F.col("loose") * F.col("jump"))).alias("score"))

    def moved(old: DataFrame, new: DataFrame) -> bool:
        gap = old.select("node", F.col("score").alias("was")).join(new, "node").agg(F.max(F.abs(F.col("score") - F.col("was")))).first()[0]
        return gap is not None and gap > tol

    start = nodes.withColumn("score", F.col("jump"))
    if rounds is None:
        return until_fixpoint(start, step, moved, max_iter).select("node", "score")
    rank = start
    for i in range(rounds):
        rank = step(rank)
        if i % 3 == 2 and i < rounds - 1:
            rank = cut(rank)
    return rank.select("node", "score")


def pagerank_arcs(arcs: DataFrame, **kw) -> DataFrame:
    """(node, score) of a directed graph arcs(src, dst); nodes without arcs out are dangling."""
    nodes = arcs.select(F.col("src").alias("node_id")).union(arcs.select("dst")).distinct()

    class Directed:
        pass

    g = Directed()
    g.nodes, g.arcs = nodes, lambda: arcs
    return pagerank(g, **kw)


def power_iteration(matrix: DataFrame, rounds: int = 20) -> tuple[DataFrame, float]:
    """Dominant eigenvector (i, x) of matrix(i, j, v), of largest entry 1, and its eigenvalue."""
    x = matrix.select(F.col("j").alias("i")).union(matrix.select("i")).distinct().withColumn("x", F.lit(1.0))
    value = 0.0
    for _ in range(rounds):
        y = cut(matrix.join(x.select(F.col("i").alias("j"), "x"), "j").groupBy("i").agg(F.sum(F.col("v") * F.col("x")).alias("y")))
        value = y.agg(F.max(F.abs("y"))).first()[0] or 1.0
        x = y.select("i", (F.col("y") / value).alias("x"))
    return x, value


def local_capacity(g: PropertyGraph, node_cap: Column | None = None, edge_cap: Column | None = None) -> DataFrame:
    """(node, score): capacity times the sum of incident bandwidth."""
    bw = g.arcs().groupBy(F.col("src").alias("node_id")).agg(F.sum(edge_cap if edge_cap is not None else F.col("bw_cap")).alias("bw"))
    cap = node_cap if node_cap is not None else F.col("cpu_cap")
    return g.nodes.join(bw, "node_id", "left").select(F.col("node_id").alias("node"), (cap * F.coalesce("bw", F.lit(0))).alias("score"))


def local_capacity_edges(g: PropertyGraph) -> DataFrame:
    """(edge_id, score): bandwidth times the sum of the ends' scores."""
    score = local_capacity(g)
    ends = g.edges.select("edge_id", "bw_cap", F.explode(F.array("u", "v")).alias("node"))
    return ends.join(score, "node").groupBy("edge_id", "bw_cap").agg(F.sum("score").alias("s")).select("edge_id", (F.col("bw_cap") * F.col("s")).alias("score"))
