"""Placement of whole batches of requests as a pipeline of the toolbox's kernels, all of them DataFrame operators.

A pipeline is a list of steps; each takes the state of a batch and returns the next one. The four strategies in eight variants are pipelines, and users put
their own together from the same steps. All requests of a batch are placed together: fits go in waves, groups of hosts are filled in parallel, paths of all links are searched at once and links
are granted by order of request. This approximates the exact order of engine.place(), which works request by request; measures.mode_gap() shows how far.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphplace.operators import cluster, fit, paths
from graphplace.plans.iterate import cut
from graphplace.plans.simulator import clustered, switch_hosts
from graphplace.sources.model import PropertyGraph

#: Virtual nodes of a request, at most: an item's number is vi_id * this + vnode.
MAX_VNODES = 1 << 20


@dataclass(frozen=True)
class Batch:
    """packed: requests as simulator.pack() makes them. parts: what is fitted next (vi_id, vnode, part, cpu); cell: cluster by part; hosts: node_map so far;
    lost: (vi_id, reason)."""

    graph: PropertyGraph
    packed: DataFrame
    assign: DataFrame | None = None
    parts: DataFrame | None = None
    cells: DataFrame | None = None
    node_map: DataFrame | None = None
    link_map: DataFrame | None = None
    lost: DataFrame | None = None

    def vnodes(self) -> DataFrame:
        return self.packed.select("vi_id", F.inline("vnodes"))

    def vedges(self) -> DataFrame:
        return self.packed.select("vi_id", F.inline("vedges"))

    def open(self, rows: DataFrame) -> DataFrame:
        """Rows of requests that are not lost yet."""
        return rows if self.lost is None else rows.join(self.lost.select("vi_id"), "vi_id", "left_anti")

    def lose(self, rows: DataFrame, reason: str) -> Batch:
        new = rows.select("vi_id").distinct().withColumn("reason", F.lit(reason))
        return replace(self, lost=cut(new if self.lost is None else self.lost.unionAll(new)))

    def results(self) -> DataFrame:
        """(vi_id, accepted, reason)."""
        ids = self.packed.select("vi_id")
        return (ids.withColumn("reason", F.lit("")) if self.lost is None else ids.join(self.lost, "vi_id", "left")).select("vi_id", F.coalesce(F.col("reason") == "", F.lit(True)).alias("accepted"), F.coalesce("reason", F.lit("")).alias("reason"))


def _items(parts: DataFrame) -> DataFrame:
    """One item a part: number, demand."""
    return parts.groupBy("vi_id", "part").agg(F.sum("cpu").alias("demand")).select("vi_id", "part", (F.col("vi_id") * MAX_VNODES + F.col("part")).alias("item"), "demand")


@dataclass(frozen=True)
class Split:
    """Every VM is a part of its own; with groups, the VMs of a group are one part (the request is clustered by the topology rule)."""

    groups: bool = False
    max_group_cpu: int | None = None

    def __call__(self, b: Batch) -> Batch:
        if not self.groups:
            vms = b.vnodes().where("kind = 'vm'")
            return replace(b, parts=vms.select("vi_id", "vnode", F.col("vnode").alias("part"), "cpu"))
        _, packed = clustered(b.graph, b.packed, ("3",), max_group_cpu=self.max_group_cpu)
        rows = packed.select("vi_id", F.posexplode("vnodes").alias("at", "v"), "vgroup").select("vi_id", "v.*", F.get("vgroup", F.col("at")).alias("part"))
        return replace(b, parts=cut(rows.where("kind = 'vm'").select("vi_id", "vnode", "part", "cpu")))


@dataclass(frozen=True)
class Coarse:
    """Fit parts onto clusters of the network (found once by the topology rule), as super-nodes of the contracted graph; then each VM is a part in its part's cluster."""

    policy: str

    def __call__(self, b: Batch) -> Batch:
        assign = b.assign if b.assign is not None else clustered(b.graph, b.packed, ("2",))[0]
        rooms = cluster.contract(b.graph, assign).nodes.where("cpu_cap > 0").select(F.col("node_id").alias("host"), F.col("cpu_cap").alias("free"))
        items = cut(_items(b.open(b.parts)))
        got = cut(items.join(fit.fit_waves(items, rooms, self.policy), "item").select("vi_id", "part", F.col("host").alias("cluster")))
        b = b.lose(got.where("cluster IS NULL"), "coarse")
        cells = cut(b.open(b.parts.join(got, ["vi_id", "part"])).select("vi_id", "vnode", "cluster", "cpu"))
        return replace(b, assign=assign, cells=cells, parts=cells.select("vi_id", "vnode", F.col("vnode").alias("part"), "cpu"))


@dataclass(frozen=True)
class Fit:
    """Fit parts onto servers: in waves over all of them, or, after a coarse step, in exact order within each cluster, clusters in parallel."""

    policy: str

    def __call__(self, b: Batch) -> Batch:
        servers = b.graph.nodes.where("cpu_cap > 0").select(F.col("node_id").alias("host"), F.col("cpu_cap").alias("free"))
        if b.cells is None:
            items = cut(_items(b.open(b.parts)))
            got = items.join(fit.fit_waves(items, servers, self.policy), "item").select("vi_id", "part", "host")
            got, reason = b.open(b.parts).join(got, ["vi_id", "part"]), "node"
        else:
            members = cluster.expand_candidates(b.assign.select(F.lit(0).alias("vi_id"), F.lit(0).alias("vnode"), "cluster").distinct(), b.assign).select("host").join(servers, "host")
            members = members.join(b.assign.select(F.col("node").alias("host"), F.col("cluster").alias("cell")), "host")
            items = b.cells.select(F.col("cluster").alias("cell"), (F.col("vi_id") * MAX_VNODES + F.col("vnode")).alias("item"), F.col("cpu").alias("demand"))
            got, reason = fit.fit_cells(items, members, self.policy), "expansion"
            got = got.select(F.expr(f"item DIV {MAX_VNODES}").alias("vi_id"), (F.col("item") % MAX_VNODES).alias("vnode"), "host")
        got = cut(got.select("vi_id", "vnode", "host"))
        return replace(b.lose(got.where("host IS NULL"), reason), node_map=got)


@dataclass(frozen=True)
class Paths:
    """Put virtual switches on the switches with most bandwidth left, search the shortest paths of all virtual links at once, and grant links in order of request."""

    def __call__(self, b: Batch) -> Batch:
        g = b.graph
        bw = g.arcs().groupBy(F.col("src").alias("host")).agg(F.sum("bw_cap").alias("free"))
        sites = switch_hosts(g).select(F.col("node_id").alias("host")).join(bw, "host")
        need = b.vedges().groupBy("vi_id").agg(F.sum("bw").alias("demand"))
        first = b.open(b.vnodes().where("kind = 'vswitch'")).join(need, "vi_id")
        items = cut(first.select("vi_id", "vnode", (F.col("vi_id") * MAX_VNODES + F.col("vnode")).alias("item"), "demand"))
        got = cut(items.join(fit.fit_waves(items, sites, "worst"), "item").select("vi_id", "vnode", "host"))
        b = b.lose(got.where("host IS NULL"), "node")
        node_map = cut(b.open(b.node_map.unionAll(got)))
        ends = b.open(b.vedges()).join(node_map.select("vi_id", F.col("vnode").alias("vu"), F.col("host").alias("hu")), ["vi_id", "vu"]).join(node_map.select("vi_id", F.col("vnode").alias("vv"), F.col("host").alias("hv")), ["vi_id", "vv"])
        ends = cut(ends.select("vi_id", "vedge", "bw", "hu", "hv"))
        asked = cut(ends.where("hu <> hv").select(F.col("hu").alias("source"), F.col("hv").alias("node")).distinct())
        least = ends.agg(F.max("bw")).first()[0] or 0
        admit = F.col("bw_cap") >= least
        dist = cut(paths.sssp_many(g, asked.select("source").distinct(), admit=admit, targets=asked))
        routes = paths.extract_path(paths.all_preds(g, dist, admit=admit)).join(asked, ["source", "node"])
        hops = routes.select("source", "node", F.posexplode(F.arrays_zip(F.slice("path", F.lit(1), F.size("path") - 1).alias("a"), F.slice("path", F.lit(2), F.size("path") - 1).alias("b"))).alias("hop", "s"))
        edge = g.edges.select("edge_id", "bw_cap", F.col("u").alias("lo"), F.col("v").alias("hi"))
        hops = cut(hops.select("source", "node", "hop", F.least("s.a", "s.b").alias("lo"), F.greatest("s.a", "s.b").alias("hi")).join(edge, ["lo", "hi"]).select("source", "node", "hop", "edge_id", "bw_cap"))
        used = ends.join(hops, (F.col("hu") == F.col("source")) & (F.col("hv") == F.col("node")), "left")
        b = b.lose(used.where("hu <> hv AND edge_id IS NULL"), "link")
        used = cut(b.open(used.where("edge_id IS NOT NULL").select("vi_id", "vedge", F.col("hop").cast("long").alias("hop"), "edge_id", "bw", "bw_cap")))
        # a request that a link cannot carry beside those before it loses; what it would have used elsewhere is granted to nobody in this batch
        load = used.groupBy("edge_id", "vi_id").agg(F.sum("bw").alias("bw"), F.first("bw_cap").alias("bw_cap"))
        upto = F.sum("bw").over(Window.partitionBy("edge_id").orderBy("vi_id"))
        b = b.lose(load.withColumn("upto", upto).where("upto > bw_cap"), "link")
        return replace(b, node_map=b.open(node_map), link_map=b.open(used.select("vi_id", "vedge", "hop", "edge_id")))


@dataclass(frozen=True)
class Pipeline:
    steps: tuple

    def __call__(self, g: PropertyGraph, packed: DataFrame, assign: DataFrame | None = None) -> Batch:
        batch = Batch(g, packed, assign)
        for step in self.steps:
            batch = step(batch)
        return batch


def strategy(variant: str) -> Pipeline:
    """The pipeline of a variant such as '2-BFWF'."""
    number, order = variant.split("-")
    first, second = ({"BF": "best", "WF": "worst"}[x] for x in (order[:2], order[-2:]))
    split = Split(groups=number in "34")
    return Pipeline((split, Coarse(first), Fit(second), Paths()) if number in "24" else (split, Fit(first), Paths()))
