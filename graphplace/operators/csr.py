"""Extended compressed sparse rows: a row per node with its slots, and the map from slots to undirected edges."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphplace.sources.model import PropertyGraph


def prefix_sum(df: DataFrame, key: str, value: str, out: str, width: int = 65_536) -> DataFrame:
    """Exclusive running sum along a whole-number key, in two steps: sums of key ranges, then rows within a range.

    The one-task window sees a row per range only. Works for keys whose ranges of `width` hold a bounded number of rows."""
    keyed = df.withColumn("__range", F.floor(F.col(key) / width))
    sums = keyed.groupBy("__range").agg(F.sum(value).alias("__sum"))
    before = F.coalesce(F.sum("__sum").over(Window.orderBy("__range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    sums = sums.select("__range", before.alias("__before"))
    inside = F.coalesce(F.sum(value).over(Window.partitionBy("__range").orderBy(key).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return keyed.withColumn("__inside", inside).join(sums, "__range").withColumn(out, F.col("__inside") + F.col("__before")).drop("__range", "__inside", "__before")


def build_csr(g: PropertyGraph, directed: bool = False) -> DataFrame:
    """csr(src, so_begin, so_end, di, em); every node has a row, slots in order of target, then edge."""
    arcs = g.edges.select(F.col("u").alias("src"), F.col("v").alias("dst"), "edge_id") if directed else g.arcs().select("src", "dst", "edge_id")
    packed = arcs.groupBy("src").agg(F.array_sort(F.collect_list(F.struct("dst", "edge_id"))).alias("slots"))
    rows = g.nodes.select(F.col("node_id").alias("src")).join(packed, "src", "left").select("src", F.coalesce("slots", F.array().cast(packed.schema["slots"].dataType)).alias("slots"))
    rows = prefix_sum(rows.withColumn("n", F.size("slots").cast("long")), "src", "n", "so_begin")
    return rows.select("src", "so_begin", (F.col("so_begin") + F.col("n")).alias("so_end"), F.col("slots.dst").alias("di"), F.col("slots.edge_id").alias("em"))


def check_csr(csr: DataFrame, g: PropertyGraph) -> DataFrame:
    """One row: entries of SO, slots, twice the links, the last offset, and edges that do not stand in exactly two slots."""
    sizes = csr.agg((F.count("*") + 1).alias("so_entries"), F.sum(F.size("di")).cast("long").alias("slots"), F.max("so_end").alias("last_offset"))
    twice = csr.select(F.explode("em").alias("edge_id")).groupBy("edge_id").count().agg(F.count_if(F.expr("count <> 2")).alias("edges_not_twice"))
    return sizes.crossJoin(g.edges.agg((2 * F.count("*")).alias("twice_links"))).crossJoin(twice)  # one row each


def neighbours(csr: DataFrame, ids: DataFrame) -> DataFrame:
    """(src, slot, dst, edge_id) of the nodes in ids(src)."""
    rows = csr.join(ids, "src", "left_semi").select("src", "so_begin", F.posexplode(F.arrays_zip("di", "em")).alias("i", "s"))
    return rows.select("src", (F.col("so_begin") + F.col("i")).alias("slot"), F.col("s.di").alias("dst"), F.col("s.em").alias("edge_id"))


def arc_weight(csr: DataFrame, edges: DataFrame) -> DataFrame:
    """(src, dst, bw_cap): an edge's variable reached from its two slots through the edge map."""
    slots = csr.select("src", F.explode(F.arrays_zip("di", "em")).alias("s")).select("src", F.col("s.di").alias("dst"), F.col("s.em").alias("edge_id"))
    return slots.join(edges.select("edge_id", "bw_cap"), "edge_id").select("src", "dst", "bw_cap")
