"""The physical graph as two DataFrames."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class PropertyGraph:
    """nodes(node_id, kind, tier, cpu_cap, mem_cap, label), edges(edge_id, u < v, bw_cap); meta: name, diameter."""

    nodes: DataFrame
    edges: DataFrame
    meta: dict = field(default_factory=dict)

    def arcs(self) -> DataFrame:
        """Both directions of every edge, the edge's columns beside."""
        rest = [c for c in self.edges.columns if c not in ("u", "v")]
        there = self.edges.select(F.col("u").alias("src"), F.col("v").alias("dst"), *rest)
        return there.unionAll(self.edges.select(F.col("v").alias("src"), F.col("u").alias("dst"), *rest))

    def validate(self) -> DataFrame:
        """One row of counts that are all 0 in a sound graph: repeated nodes, repeated edge ids, loops, loose ends, negative capacities."""
        ends = self.edges.select(F.explode(F.array("u", "v")).alias("node_id"))
        loose = ends.join(self.nodes, "node_id", "left_anti").agg(F.count("*").alias("loose_ends"))
        n = self.nodes.agg((F.count("*") - F.count_distinct("node_id")).alias("repeated_nodes"), F.count_if(F.expr("cpu_cap < 0 OR mem_cap < 0")).alias("negative_nodes"))
        e = self.edges.agg((F.count("*") - F.count_distinct("edge_id")).alias("repeated_edges"), F.count_if(F.expr("u >= v")).alias("misordered"), F.count_if(F.expr("bw_cap < 0")).alias("negative_edges"))
        return n.crossJoin(e).crossJoin(loose)  # one row each
