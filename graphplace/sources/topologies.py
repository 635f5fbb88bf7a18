"""Generated topologies and requests: spark.range and arithmetic on ids, no driver loops over nodes."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphplace.functions import portable_pick
from graphplace.sources.model import PropertyGraph

SERVER_CPU, SERVER_MEM = 20, 256
#: Mbps of the links between the upper two tiers of pod_clos, and of all others.
FAST, PLAIN = 10_000, 1_000


def _div(a: Column, b: int) -> Column:
    return F.floor(a / b).cast("long")


def _nodes(spark: SparkSession, parts: list[tuple[int, int, str, str, Column]]) -> DataFrame:
    """Parts: first id, count, kind, tier, label."""
    frames = []
    for first, n, kind, tier, label in parts:
        server = kind == "server"
        frames.append(spark.range(n).select((F.col("id") + first).alias("node_id"), F.lit(kind).alias("kind"), F.lit(tier).alias("tier"), F.lit(SERVER_CPU * server).cast("long").alias("cpu_cap"), F.lit(SERVER_MEM * server).cast("long").alias("mem_cap"), label.cast("string").alias("label")))
    return reduce(DataFrame.unionAll, frames)


def _edges(parts: list[DataFrame]) -> DataFrame:
    """Number the parts' edges (i from 0 in each part) one after the other."""
    first, frames = 0, []
    for df, n in parts:
        frames.append(df.select((F.col("i") + first).alias("edge_id"), F.least("a", "b").alias("u"), F.greatest("a", "b").alias("v"), F.col("bw").cast("long").alias("bw_cap")))
        first += n
    return reduce(DataFrame.unionAll, frames)


def pod_clos(spark: SparkSession, k: int) -> PropertyGraph:
    """Three-tier fabric of k pods."""
    h = k // 2
    servers, edge0, agg0, core0 = k * h * h, k * h * h, k * h * h + k * h, k * h * h + 2 * k * h
    i = F.col("id")
    nodes = _nodes(spark, [(0, servers, "server", "server", _div(i, h * h)), (edge0, k * h, "switch", "edge", _div(i, h)), (agg0, k * h, "switch", "agg", _div(i, h)), (core0, h * h, "switch", "core", F.lit("core"))])
    up = spark.range(servers).select(i.alias("i"), i.alias("a"), (_div(i, h) + edge0).alias("b"), F.lit(PLAIN).alias("bw"))
    mid = spark.range(k * h * h).select(i.alias("i"), (_div(i, h) + edge0).alias("a"), (_div(i, h * h) * h + i % h + agg0).alias("b"), F.lit(PLAIN).alias("bw"))
    top = spark.range(k * h * h).select(i.alias("i"), (_div(i, h) + agg0).alias("a"), ((_div(i, h) % h) * h + i % h + core0).alias("b"), F.lit(FAST).alias("bw"))
    return PropertyGraph(nodes, _edges([(up, servers), (mid, k * h * h), (top, k * h * h)]), {"name": "pod_clos", "diameter": 6, "servers": servers})


def cube_modular(spark: SparkSession, n: int, k: int) -> PropertyGraph:
    """Servers numbered in base n; a level-i switch joins the servers that differ in digit i only."""
    servers, per = n ** (k + 1), n**k
    i = F.col("id")
    nodes = _nodes(spark, [(0, servers, "server", "server", _div(i, n)), (servers, (k + 1) * per, "switch", "switch", F.concat(F.lit("level"), _div(i, per)))])
    level, s = (i % (k + 1)), _div(i, k + 1)
    switch = reduce(lambda rest, j: F.when(level == j, servers + j * per + _div(s, n ** (j + 1)) * n**j + s % n**j).otherwise(rest), range(k + 1), F.lit(-1))
    links = spark.range(servers * (k + 1)).select(i.alias("i"), s.alias("a"), switch.cast("long").alias("b"), F.lit(PLAIN).alias("bw"))
    return PropertyGraph(nodes, _edges([(links, servers * (k + 1))]), {"name": "cube_modular", "diameter": 2 * (k + 1), "servers": servers})


def cell_sizes(n: int, k: int) -> list[int]:
    t = [n]
    for _ in range(k):
        t.append(t[-1] * (t[-1] + 1))
    return t


def recursive_cells(spark: SparkSession, n: int, k: int) -> PropertyGraph:
    """Cells of n servers on a mini-switch; at each level every two cells share one server-to-server link."""
    t = cell_sizes(n, k)
    servers = t[k]
    i = F.col("id")
    nodes = _nodes(spark, [(0, servers, "server", "server", _div(i, t[max(0, k - 1)])), (servers, servers // n, "switch", "mini", _div(i * n, t[max(0, k - 1)]))])
    links = [(spark.range(servers).select(i.alias("i"), i.alias("a"), (_div(i, n) + servers).alias("b"), F.lit(PLAIN).alias("bw")), servers)]
    for j in range(1, k + 1):
        r = i % t[j]
        cell, slot = _div(r, t[j - 1]), r % t[j - 1]
        other = i - r + F.when(slot >= cell, (slot + 1) * t[j - 1] + cell).otherwise(slot * t[j - 1] + cell - 1)
        # of the two ends, the one in the lower cell numbers the link: cells c < d of a block, d's place in a triangle
        low = slot >= cell
        size = t[j - 1] + 1
        number = _div(i, t[j]) * (size * (size - 1) // 2) + cell * (2 * size - cell - 1) / 2 + (slot + 1 - cell - 1)
        links.append((spark.range(servers).where(low).select(F.floor(number).cast("long").alias("i"), i.alias("a"), other.cast("long").alias("b"), F.lit(PLAIN).alias("bw")), servers // 2))
    return PropertyGraph(nodes, _edges(links), {"name": "recursive_cells", "diameter": None, "servers": servers})


def tree_requests(spark: SparkSession, n: int, seed: int = 0, per: str = "request", intervals: int = 100, ids: DataFrame | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """n requests (or one for each row of ids(vi_id)) shaped as four-level trees, 4 to 7 children a node (one draw a request, or one a level with per='level'):
    VMs are leaves, switches inner nodes. Returns vi_meta, vi_nodes, vi_edges."""
    vi = spark.range(n).withColumnRenamed("id", "vi_id") if ids is None else ids

    def fan(level: int) -> Column:
        return 4 + portable_pick(f"{seed}:fan{level if per == 'level' else 0}", F.col("vi_id"), 4)

    vi = vi.select(
        "vi_id", fan(1).alias("f1"), fan(2).alias("f2"), fan(3).alias("f3"), portable_pick(f"{seed}:arrive", F.col("vi_id"), intervals).cast("int").alias("arrive"),
        (10 + portable_pick(f"{seed}:life", F.col("vi_id"), 41)).cast("int").alias("life"), F.when(portable_pick(f"{seed}:class", F.col("vi_id"), 2) == 0, "medium").otherwise("xlarge").alias("vm_class"),
    )
    meta = vi.select("vi_id", "arrive", "life", (F.col("arrive") + F.col("life")).alias("depart"), "vm_class", F.lit(seed).alias("seed"))
    first2, first3 = 1 + F.col("f1"), 1 + F.col("f1") + F.col("f1") * F.col("f2")
    total = first3 + F.col("f1") * F.col("f2") * F.col("f3")
    every = vi.withColumn("vnode", F.explode(F.sequence(F.lit(0).cast("long"), total - 1)))
    v, vm = F.col("vnode"), F.col("vnode") >= first3
    cpu = F.when(F.col("vm_class") == "medium", 2).otherwise(4)
    nodes = every.select("vi_id", "vnode", F.when(vm, "vm").otherwise("vswitch").alias("kind"), F.when(vm, cpu).otherwise(0).cast("long").alias("cpu"), F.when(vm, cpu * cpu).otherwise(0).cast("long").alias("mem"))
    parent = F.when(v < first2, F.lit(0)).when(v < first3, 1 + F.floor((v - first2) / F.col("f2"))).otherwise(first2 + F.floor((v - first3) / F.col("f3"))).cast("long")
    bw = F.when(portable_pick(f"{seed}:bw", F.concat_ws(".", "vi_id", "vnode"), 2) == 0, 3).otherwise(30).cast("long")
    edges = every.where("vnode > 0").select("vi_id", (v - 1).alias("vedge"), parent.alias("vu"), v.alias("vv"), bw.alias("bw"))
    return meta, nodes, edges
