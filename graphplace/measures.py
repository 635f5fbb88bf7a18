"""Measures over simulation logs: one aggregation each."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

RUN = ("scenario", "seed")


def acceptance(results: DataFrame) -> DataFrame:
    """Accepted of submitted in percent."""
    return results.groupBy(*RUN).agg(F.count("*").alias("submitted"), F.count_if("accepted").alias("n_accepted"), F.round(100 * F.avg(F.col("accepted").cast("int")), 6).alias("rate"))


def acceptance_over_time(intervals: DataFrame) -> DataFrame:
    return intervals.select(*RUN, "interval", "accepted", "submitted", F.round(100 * F.col("accepted") / F.nullif("submitted", F.lit(0)), 6).alias("rate"))


def vcpus(intervals: DataFrame) -> DataFrame:
    return intervals.select(*RUN, "interval", "vcpus")


def fragmentation(intervals: DataFrame, what: str = "servers") -> DataFrame:
    """Share of servers or links in use, and the share of their capacity in use (footprint), in percent; and the count in use. Shares are null where there are none, or none with capacity."""
    used, cap = ("cpu_used", "cpu_cap") if what == "servers" else ("bw_used", "bw_cap")
    share = lambda part, of: F.round(100 * F.col(part) / F.nullif(of, F.lit(0)), 6)
    return intervals.select(*RUN, "interval", share(f"used_{what}", F.col(what)).alias("fragmentation"), share(used, F.col(cap)).alias("footprint"), F.col(f"used_{what}").alias("active"))


def trace(intervals: DataFrame, what: str = "servers", buckets: int = 20) -> DataFrame:
    """Mean fragmentation by footprint bucket."""
    at = F.width_bucket("footprint", F.lit(0.0), F.lit(100.0), F.lit(buckets))
    return fragmentation(intervals, what).groupBy(*RUN, at.alias("bucket")).agg(F.round(F.avg("fragmentation"), 6).alias("fragmentation"))


BANDS = ("idle", "to_20", "to_40", "to_60", "to_80", "over_80")


def band(used, cap):
    p = 100 * used / cap
    return F.when(used == 0, "idle").when(p <= 20, "to_20").when(p <= 40, "to_40").when(p <= 60, "to_60").when(p <= 80, "to_80").otherwise("over_80")


def link_bands(links: DataFrame) -> DataFrame:
    """Links in each band of load, by interval."""
    rows = links.withColumn("band", band(F.col("bw_used"), F.col("bw_cap")))
    return rows.groupBy(*RUN, "interval").pivot("band", list(BANDS)).count().na.fill(0)


def alloc_time(results: DataFrame) -> DataFrame:
    """Milliseconds a request, and the line through (size, ms)."""
    return results.groupBy(*RUN).agg(F.avg("ms").alias("mean_ms"), F.regr_slope("ms", "size").alias("ms_per_node"), F.regr_r2("ms", "size").alias("r2"))


def class_mix(results: DataFrame) -> DataFrame:
    return results.where("accepted").groupBy(*RUN).pivot("vm_class", ["medium", "xlarge"]).count().na.fill(0)


def reject_reasons(results: DataFrame) -> DataFrame:
    return results.where("NOT accepted").groupBy(*RUN, "reason").count()


def seed_means(results: DataFrame) -> DataFrame:
    return acceptance(results).groupBy("scenario").agg(F.count("*").alias("runs"), F.round(F.avg("rate"), 6).alias("mean_rate"), F.round(F.stddev_samp("rate"), 6).alias("sd_rate"))


def path_cost(link_map: DataFrame, vi_edges: DataFrame | None = None) -> DataFrame:
    """Routed virtual links, hops, mean hops; with vi_edges(vi_id, vedge, bw) also the sum of bandwidth times hops."""
    per = link_map.groupBy(*RUN, "vi_id", "vedge").agg(F.count("*").alias("hops"))
    more = []
    if vi_edges is not None:
        per = per.join(vi_edges.select("vi_id", "vedge", "bw"), ["vi_id", "vedge"])
        more = [F.sum(F.col("hops") * F.col("bw")).alias("bw_hops")]
    return per.groupBy(*RUN).agg(F.count("*").alias("routed"), F.sum("hops").alias("hops"), F.round(F.avg("hops"), 6).alias("mean_hops"), *more)


def load_from_maps(results: DataFrame, meta: DataFrame, node_map: DataFrame, vi_nodes: DataFrame, link_map: DataFrame, vi_edges: DataFrame, nodes: DataFrame, edges: DataFrame, intervals: int = 100) -> tuple[DataFrame, DataFrame]:
    """(interval log, link log) of accepted requests from their maps: what lives from its arrival until before its departure counts.

    Deltas are summed by interval first, so work grows with requests and their parts, not with parts times lifetimes; running sums go along the intervals of one resource."""
    live = results.where("accepted").select(*RUN, "vi_id").join(meta.select("vi_id", "arrive", "depart"), "vi_id")

    def changes(rows: DataFrame, keys: list[str], amount: str) -> DataFrame:
        """Running amount and count by resource, at the intervals at which they change."""
        both = F.explode(F.array(F.struct(F.col("arrive").alias("interval"), F.lit(1).alias("sign")), F.struct(F.col("depart").alias("interval"), F.lit(-1).alias("sign")))).alias("d")
        deltas = rows.select(*RUN, *keys, amount, both).where(F.col("d.interval") < intervals).groupBy(*RUN, *keys, F.col("d.interval").alias("interval")).agg(F.sum(F.col("d.sign") * F.col(amount)).alias("dx"), F.sum("d.sign").alias("dn"))
        along = Window.partitionBy(*RUN, *keys).orderBy("interval")
        upto = along.rowsBetween(Window.unboundedPreceding, 0)
        return deltas.select(*RUN, *keys, "interval", F.coalesce(F.lead("interval").over(along), F.lit(intervals)).alias("until"), F.sum("dx").over(upto).alias("x"), F.sum("dn").over(upto).alias("n"))

    hosts = node_map.join(vi_nodes.where("kind = 'vm'").select("vi_id", "vnode", "cpu"), ["vi_id", "vnode"]).join(live, [*RUN, "vi_id"])
    links = link_map.join(vi_edges.select("vi_id", "vedge", "bw"), ["vi_id", "vedge"]).join(live, [*RUN, "vi_id"])

    def totals(state: DataFrame, used: str, amount: str) -> DataFrame:
        each = state.where("n > 0").select(*RUN, "x", F.explode(F.sequence("interval", F.col("until") - 1)).alias("interval"))
        return each.groupBy(*RUN, "interval").agg(F.count("*").alias(used), F.sum("x").alias(amount))

    on_links = changes(links, ["edge_id"], "bw")
    come = results.join(meta.select("vi_id", "arrive"), "vi_id") if "arrive" not in results.columns else results
    grid = results.select(*RUN).distinct().select(*RUN, F.explode(F.sequence(F.lit(0), F.lit(intervals - 1))).alias("interval"))
    per = come.groupBy(*RUN, F.col("arrive").alias("interval")).agg(F.count_if("accepted").alias("a"), F.count("*").alias("s"))
    run = Window.partitionBy(*RUN).orderBy("interval").rowsBetween(Window.unboundedPreceding, 0)
    counts = grid.join(per, [*RUN, "interval"], "left").select(*RUN, "interval", F.sum(F.coalesce("a", F.lit(0))).over(run).alias("accepted"), F.sum(F.coalesce("s", F.lit(0))).over(run).alias("submitted"))
    caps = nodes.agg(F.count_if(F.col("cpu_cap") > 0).alias("servers"), F.sum("cpu_cap").alias("cpu_cap")).crossJoin(edges.agg(F.count("*").alias("links"), F.sum("bw_cap").alias("bw_cap")))  # one row each
    log = counts.join(totals(changes(hosts, ["host"], "cpu"), "used_servers", "cpu_used"), [*RUN, "interval"], "left").join(totals(on_links, "used_links", "bw_used"), [*RUN, "interval"], "left").na.fill(0)
    log = log.withColumn("vcpus", F.col("cpu_used")).crossJoin(F.broadcast(caps))  # one row
    busy = on_links.where("n > 0").select(*RUN, F.explode(F.sequence("interval", F.col("until") - 1)).alias("interval"), "edge_id", F.col("x").alias("bw_used"))
    every = grid.crossJoin(edges.select("edge_id", "bw_cap"))  # a row for each interval and link: the log's own size
    link_log = every.join(busy, [*RUN, "interval", "edge_id"], "left").na.fill(0, ["bw_used"])
    return log.select(*RUN, "interval", "accepted", "submitted", "vcpus", "used_servers", "used_links", "cpu_used", "bw_used", "servers", "links", "cpu_cap", "bw_cap"), link_log.select(*RUN, "interval", "edge_id", "bw_used", "bw_cap")


def agreement(assign: DataFrame, planted: DataFrame) -> DataFrame:
    """How far clusters agree with planted groups (node, label): pairs together in both, in either, and the adjusted share (Rand index)."""
    def pairs(c):
        return F.sum(F.col(c).cast("double") * (F.col(c) - 1) / 2)

    both = assign.select("node", "cluster").join(planted.select("node", "label"), "node")
    cell = both.groupBy("cluster", "label").agg(F.count("*").alias("n")).agg(pairs("n").alias("together"))
    rows = both.groupBy("cluster").agg(F.count("*").alias("n")).agg(pairs("n").alias("in_clusters"))
    cols = both.groupBy("label").agg(F.count("*").alias("n")).agg(pairs("n").alias("in_labels"), F.sum("n").alias("nodes"))
    row = cell.crossJoin(rows).crossJoin(cols)  # one row each
    chance = F.col("in_clusters") * F.col("in_labels") / (F.col("nodes") * (F.col("nodes") - 1) / 2)
    top = (F.col("in_clusters") + F.col("in_labels")) / 2
    return row.select("together", "in_clusters", "in_labels", F.round((F.col("together") - chance) / F.nullif(top - chance, F.lit(0.0)), 6).alias("adjusted_rand"))


def mode_gap(a: DataFrame, b: DataFrame) -> DataFrame:
    """Requests that only one of two modes accepts."""
    x, y = (d.where("accepted").select("vi_id") for d in (a, b))
    return x.exceptAll(y).agg(F.count("*").alias("only_first")).crossJoin(y.exceptAll(x).agg(F.count("*").alias("only_second")))  # one row each


def cluster_quality(edges: DataFrame, assign: DataFrame) -> DataFrame:
    """Clusters, largest and smallest, weight cut, and modularity."""
    a = assign.select("node", "cluster")
    e = edges.join(a.select(F.col("node").alias("u"), F.col("cluster").alias("cu")), "u").join(a.select(F.col("node").alias("v"), F.col("cluster").alias("cv")), "v")
    inside = e.agg(F.sum("bw_cap").alias("all_w"), F.sum(F.when(F.col("cu") != F.col("cv"), F.col("bw_cap")).otherwise(0)).alias("cut_w"))
    degree = e.select(F.explode(F.array("cu", "cv")).alias("cluster"), "bw_cap").groupBy("cluster").agg(F.sum("bw_cap").alias("deg")).agg(F.sum(F.col("deg").cast("double") * F.col("deg")).alias("deg2"))
    sizes = a.groupBy("cluster").count().agg(F.count("*").alias("clusters"), F.min("count").alias("smallest"), F.max("count").alias("largest"))
    row = sizes.crossJoin(inside).crossJoin(degree)  # one row each
    return row.select("clusters", "smallest", "largest", "all_w", "cut_w", F.round(1 - F.col("cut_w") / F.col("all_w") - F.col("deg2") / (4 * F.col("all_w").cast("double") * F.col("all_w")), 6).alias("modularity"))


def distance_sum(assign: DataFrame, dist: DataFrame) -> DataFrame:
    """Sum of distances between members of the same cluster, every pair once."""
    a = assign.select("node", "cluster")
    both = dist.join(a.select(F.col("node").alias("i"), "cluster"), "i").join(a.select(F.col("node").alias("j"), F.col("cluster").alias("c2")), "j").where("cluster = c2 AND i < j")
    return both.agg(F.coalesce(F.sum("d"), F.lit(0)).alias("within"))


def interval_live(meta: DataFrame, intervals: int = 100) -> DataFrame:
    """Live requests per interval, of all submitted."""
    rows = meta.select("vi_id", F.explode(F.sequence("arrive", F.least(F.col("depart") - 1, F.lit(intervals - 1)))).alias("interval"))
    return rows.groupBy("interval").agg(F.count("*").alias("live"))


__all__ = [n for n in dir() if not n.startswith("_") and n not in ("DataFrame", "Window", "F", "annotations")]
