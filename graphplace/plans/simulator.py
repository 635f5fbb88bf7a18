"""The simulator: one task per scenario (topology, variant, seed, cell), exact order inside a task."""

from __future__ import annotations

import itertools
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphplace.baselines import serial
from graphplace.operators import cluster as cluster_ops
from graphplace.plans import engine
from graphplace.plans.iterate import cut
from graphplace.sources.model import PropertyGraph

LOG_SCHEMA = "scenario string, seed int, cell long, kind string, a long, b long, c long, d long, e long, f long, g long, h long, i long, j long, k long, l long, s string, t string, x double"
#: Nodes and links that go to every task; a larger graph is cut into cells first.
MAX_GRAPH_ROWS = 2_000_000


def pack(meta: DataFrame, nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """One row per request with its nodes and links in order."""
    n = nodes.groupBy("vi_id").agg(F.array_sort(F.collect_list(F.struct("vnode", "kind", "cpu", "mem"))).alias("vnodes"))
    e = edges.groupBy("vi_id").agg(F.array_sort(F.collect_list(F.struct("vedge", "vu", "vv", "bw"))).alias("vedges"))
    return meta.join(n, "vi_id").join(e, "vi_id", "left").select("vi_id", "arrive", "depart", "vm_class", "vnodes", F.coalesce("vedges", F.array().cast("array<struct<vedge:bigint,vu:bigint,vv:bigint,bw:bigint>>")).alias("vedges"))


def scenario_grid(spark: SparkSession, variants=serial.VARIANTS, seeds=range(1)) -> DataFrame:
    """(scenario, seed), a row for each run."""
    names = F.explode(F.array(*map(F.lit, variants))).alias("scenario")
    return spark.range(1).select(names).select("scenario", F.explode(F.array(*[F.lit(int(s)) for s in seeds])).alias("seed"))


def switch_hosts(g: PropertyGraph) -> DataFrame:
    """Switches that may host virtual switches: the tier next to the servers."""
    tiers = {r[0] for r in g.nodes.where("kind = 'switch'").select("tier").distinct().collect()}
    tier = "agg" if "agg" in tiers and "edge" not in tiers else "edge" if "edge" in tiers else None
    found = g.nodes.where("kind = 'switch'")
    return found.where(F.col("tier") == tier) if tier else found


def network_rows(g: PropertyGraph, assign: DataFrame | None = None) -> tuple[list, list, dict, list]:
    """Nodes, links, clusters and switches for the tasks; refuses graphs beyond MAX_GRAPH_ROWS."""
    if g.nodes.count() + g.edges.count() > MAX_GRAPH_ROWS:
        raise ValueError("the graph is too large to send whole: split it into cells")
    nodes = [tuple(r) for r in g.nodes.select("node_id", "cpu_cap", "mem_cap").collect()]
    links = [tuple(r) for r in g.edges.select("edge_id", "u", "v", "bw_cap").collect()]
    cluster = {r["node"]: r["cluster"] for r in assign.select("node", "cluster").collect()} if assign is not None else {}
    return nodes, links, cluster, [r[0] for r in switch_hosts(g).select("node_id").collect()]


def cell_of(nodes: list, links: list, cluster: dict, switches: list, cells: int = 1, cell: int = 0) -> engine.Cell:
    """One cell: all switches, every cells-th server, the links between them."""
    mine = [n for n in nodes if n[1] == 0 or n[0] % cells == cell]
    here = {n[0] for n in mine}
    return engine.Cell(mine, [e for e in links if e[1] in here and e[2] in here], cluster, switches)


def serial_network(nodes: list, links: list, cluster: dict, switches: list) -> serial.Network:
    """The same for the serial baseline."""
    return serial.Network({i: c for i, c, _ in nodes if c > 0}, {i: m for i, c, m in nodes if c > 0}, {e: (u, v, w) for e, u, v, w in links}, sorted(switches), dict(cluster))


def clustered(g: PropertyGraph, requests: DataFrame, variants, assign: DataFrame | None = None, max_group_cpu: int | None = None, method: str | None = None) -> tuple[DataFrame | None, DataFrame]:
    """What the variants need: the network's clusters (found once and kept) and the requests' groups, both by the topology rule."""
    if any(v[0] in "24" for v in variants) and assign is None:
        k = {} if cluster_ops.pick_clusterer(g.meta) == "mcl" else {"k": cluster_ops.suggest_k(g.nodes.where("kind = 'server'").count(), mean_size(requests))}
        assign = cluster_ops.cluster_once(g, **k)
    if any(v[0] in "34" for v in variants) and "vgroup" not in requests.columns:
        host = g.nodes.agg(F.max("cpu_cap")).first()[0] or 1
        requests = cluster_ops.request_groups(requests, method or cluster_ops.pick_clusterer(g.meta), host, max_group_cpu)
    return assign, requests


def mean_size(requests: DataFrame) -> float:
    return requests.agg(F.avg(F.size("vnodes"))).first()[0] or 1.0


def simulate(g: PropertyGraph, requests: DataFrame, variants=serial.VARIANTS, seeds=(0,), assign: DataFrame | None = None, intervals: int = 100, cells: int = 1, tie: str = "lex", retry_rejected: int = 0, max_group_cpu: int | None = None, baseline: bool = False) -> DataFrame:
    """Raw log of all runs in one table (see the readers below). `requests` as pack() makes them, with a column seed if seeds differ.

    A task runs one (scenario, seed, cell) in exact order. With cells > 1 servers and requests are dealt over cells, which run in parallel with their share of the servers; this departs
    from the one global order, which measures.mode_gap() shows. baseline=True runs the serial baseline in place of the engine."""
    spark = requests.sparkSession
    assign, requests = clustered(g, requests, variants, assign, max_group_cpu)
    nodes, links, cluster, switches = network_rows(g, assign)
    grid = scenario_grid(spark, variants, seeds)
    with_seed = requests if "seed" in requests.columns else requests.withColumn("seed", F.lit(int(seeds[0])))
    if "seed" not in requests.columns and len(tuple(seeds)) > 1:
        with_seed = requests.crossJoin(F.broadcast(spark.range(1).select(F.explode(F.array(*[F.lit(int(s)) for s in seeds])).alias("seed"))))  # a row for each seed
    rows = with_seed.join(F.broadcast(grid), "seed").withColumn("cell", F.pmod(F.xxhash64("vi_id"), F.lit(cells)).cast("long"))
    grouped = "vgroup" in rows.columns

    keys = ("scenario", "seed", "cell")

    def batch_of(key, kind, columns, texts=(None, None), x=None):
        import pyarrow as pa

        n = len(columns[0])
        made = [pa.array([k] * n, t) for k, t in zip((*key, kind), (pa.string(), pa.int32(), pa.int64(), pa.string()))]
        made += [pa.array(c, pa.int64()) for c in columns] + [pa.nulls(n, pa.int64())] * (12 - len(columns))
        made += [pa.nulls(n, pa.string()) if c is None else pa.array(c, pa.string()) for c in texts] + [pa.nulls(n, pa.float64()) if x is None else pa.array(x, pa.float64())]
        return pa.RecordBatch.from_arrays(made, [*keys, "kind", *"abcdefghijkl", "s", "t", "x"])

    def as_batch(key, kind, found):
        if kind == "vi_result":
            c = list(zip(*found))
            return batch_of(key, kind, [c[0], c[1], c[3], [int(y) for y in c[4]]], (c[2], c[5]), c[6])
        return batch_of(key, kind, found if isinstance(found[0], np.ndarray) else list(zip(*found)))

    def run(batches):
        for key, part in itertools.groupby(requests_in(batches, keys), key=lambda x: x[0]):
            for kind, found in engine.events(cell_of(nodes, links, cluster, switches, cells, key[2]), (r for _, r in part), key[0], intervals, retry_rejected, tie):
                if len(found) and len(found[0]):
                    yield as_batch(key, kind, found)

    def run_baseline(key, part):
        import pyarrow as pa

        key = tuple(k.as_py() for k in key)
        reqs = part.select(["vi_id", "arrive", "depart", "vm_class", "vnodes", "vedges", *(["vgroup"] if grouped else [])]).to_pylist()
        for r in reqs:
            r["vnodes"] = [tuple(x[c] for c in ("vnode", "kind", "cpu", "mem")) for x in r["vnodes"]]
            r["vedges"] = [tuple(x[c] for c in ("vedge", "vu", "vv", "bw")) for x in r["vedges"]]
            r["group"] = dict(zip((v[0] for v in r["vnodes"]), r["vgroup"])) if grouped else None
        out = serial.simulate(serial_network(nodes, links, cluster, switches), reqs, key[0], intervals, retry_rejected)
        return pa.Table.from_batches([as_batch(key, kind, found) for kind, found in out.items() if found])

    if baseline:
        return cut(rows.groupBy(*keys).applyInArrow(run_baseline, LOG_SCHEMA))
    # requests stream through their task in order of arrival; more partitions than runs, so that few share one
    runs = min(400, 4 * len(tuple(variants)) * len(tuple(seeds)) * cells)
    return cut(rows.repartition(runs, *keys).sortWithinPartitions(*keys, "arrive", "vi_id").mapInArrow(run, LOG_SCHEMA))


def requests_in(batches: Iterator, keys: tuple) -> Iterator[tuple[tuple, engine.Request]]:
    """(key, request) of packed rows, their lists read as arrays."""
    import pyarrow.compute as pc

    def cuts(column):
        return np.concatenate([[0], np.cumsum(pc.fill_null(pc.list_value_length(column), 0).to_numpy(zero_copy_only=False))])

    for batch in batches:
        key = list(zip(*(batch[k].to_pylist() for k in keys)))
        plain = [batch[c].to_pylist() for c in ("vi_id", "arrive", "depart", "vm_class")]
        v, e = batch["vnodes"].flatten(), batch["vedges"].flatten()
        at_v, at_e = cuts(batch["vnodes"]), cuts(batch["vedges"])
        of_v = [pc.equal(v.field(c), "vm").to_numpy(zero_copy_only=False) if c == "kind" else v.field(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("vnode", "kind", "cpu", "mem")]
        of_e = [e.field(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("vedge", "vu", "vv", "bw")]
        group, at_g = np.zeros(0, np.int64), np.zeros(len(key) + 1, np.int64)
        if "vgroup" in batch.schema.names:
            group, at_g = batch["vgroup"].flatten().to_numpy(zero_copy_only=False).astype(np.int64), cuts(batch["vgroup"])
        for i, k in enumerate(key):
            # copies, so that what is kept of a request does not keep its batch
            mine = [[c[at[i] : at[i + 1]].copy() for c in cols] for cols, at in ((of_v, at_v), (of_e, at_e), ([group], at_g))]
            yield k, engine.Request(*(c[i] for c in plain), *mine[0], *mine[1], mine[2][0])


def request_of(r: dict) -> engine.Request:
    """A packed request as arrays."""
    v, e = r["vnodes"], r["vedges"]
    column = lambda rows, name: np.array([x[name] for x in rows], np.int64)
    return engine.Request(r["vi_id"], r["arrive"], r["depart"], r["vm_class"], column(v, "vnode"), np.array([x["kind"] == "vm" for x in v]), column(v, "cpu"), column(v, "mem"), column(e, "vedge"), column(e, "vu"), column(e, "vv"), column(e, "bw"), np.array(r.get("vgroup") or [], np.int64))


def vi_result(log: DataFrame) -> DataFrame:
    return log.where("kind = 'vi_result'").select("scenario", "seed", F.col("a").alias("vi_id"), F.col("b").cast("int").alias("arrive"), F.col("s").alias("vm_class"), F.col("c").alias("size"), (F.col("d") == 1).alias("accepted"), F.col("t").alias("reason"), F.col("x").alias("ms"))


def node_map(log: DataFrame) -> DataFrame:
    return log.where("kind = 'node_map'").select("scenario", "seed", F.col("a").alias("vi_id"), F.col("b").alias("vnode"), F.col("c").alias("host"))


def link_map(log: DataFrame) -> DataFrame:
    return log.where("kind = 'link_map'").select("scenario", "seed", F.col("a").alias("vi_id"), F.col("b").alias("vedge"), F.col("c").alias("hop"), F.col("d").alias("edge_id"))


def interval_log(log: DataFrame) -> DataFrame:
    names = ("interval", "accepted", "submitted", "vcpus", "used_servers", "used_links", "cpu_used", "bw_used", "servers", "links", "cpu_cap", "bw_cap")
    rows = log.where("kind = 'interval_log'").select("scenario", "seed", *[F.col(c).alias(n) for c, n in zip("abcdefghijkl", names)])
    return rows.groupBy("scenario", "seed", "interval").agg(*[F.sum(n).alias(n) for n in names[1:]])


def link_log(log: DataFrame) -> DataFrame:
    return log.where("kind = 'link_log'").select("scenario", "seed", F.col("a").alias("interval"), F.col("b").alias("edge_id"), F.col("c").alias("bw_used"), F.col("d").alias("bw_cap"))
