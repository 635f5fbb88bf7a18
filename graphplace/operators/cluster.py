"""Clustering: K-Means whose centres are nodes, K-Means on vectors, Markov clustering; contraction and expansion."""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphplace.functions import portable_hash
from graphplace.operators.paths import split_leaves, sssp_many
from graphplace.plans.iterate import cut
from graphplace.sources.model import PropertyGraph


def first_centres(nodes: DataFrame, k: int, seed: int = 0) -> DataFrame:
    """(cluster, center): the k nodes of lowest hash; clusters are numbered by centre."""
    low = nodes.select("node").orderBy(portable_hash(seed, F.col("node")), "node").limit(k)  # k rows
    return low.select((F.row_number().over(Window.orderBy("node")) - 1).cast("long").alias("cluster"), F.col("node").alias("center"))


def assign_nearest(dist: DataFrame, centres: DataFrame) -> DataFrame:
    """(node, cluster) by dist(i, j, d) to the centres; ties go to the smaller cluster."""
    near = dist.join(F.broadcast(centres), F.col("j") == F.col("center"))  # k rows, bounded by the parameter
    return near.groupBy(F.col("i").alias("node")).agg(F.min_by("cluster", F.struct("d", "cluster")).alias("cluster"))


def recentre(dist: DataFrame, assign: DataFrame, centres: DataFrame) -> DataFrame:
    """The member with the least summed distance to its co-members; an emptied cluster keeps its centre."""
    both = dist.join(assign.select(F.col("node").alias("i"), "cluster"), "i").join(assign.select(F.col("node").alias("j"), F.col("cluster").alias("c2")), "j").where("cluster = c2")
    sums = both.groupBy("cluster", "i").agg(F.sum("d").alias("s"))
    best = sums.groupBy("cluster").agg(F.min_by("i", F.struct("s", "i")).alias("new"))
    return centres.join(best, "cluster", "left").select("cluster", F.coalesce("new", "center").alias("center"))


class LeafDistances:
    """Distances by the graph without its leaves: found(source, node, dist) of the nodes where `ends` stand. A cluster's members at one node count as one group, so nothing grows with pairs of leaves."""

    def __init__(self, g: PropertyGraph, weight: Column | None = None):
        self.weight, self.table = weight, None
        self.core, self.ends, _ = split_leaves(g, weight)

    def keep(self) -> LeafDistances:
        """Keep all pairs where ends stand."""
        self.table = cut(self.search(self.core.nodes.select(F.col("node_id").alias("source"))))
        return self

    def search(self, sources: DataFrame) -> DataFrame:
        return self.table if self.table is not None else sssp_many(self.core, sources.distinct(), self.weight)

    def nearest(self, centres: DataFrame) -> DataFrame:
        """(node, cluster) by the distance from the centres; ties go to the smaller cluster."""
        of = cut(centres.join(self.ends, F.col("center") == F.col("node")).select("cluster", "center", F.col("at").alias("source"), "away"))
        found = self.search(of.select("source")).join(F.broadcast(of), "source").select("cluster", "center", "away", "dist", F.col("node").alias("at"))  # k rows, bounded by the parameter
        d = F.when(F.col("node") == F.col("center"), 0).otherwise(F.col("away") + F.col("dist") + F.col("back"))
        return found.join(self.ends.select("node", "at", "back"), "at").groupBy("node").agg(F.min_by("cluster", F.struct(d.alias("d"), "cluster")).alias("cluster"))

    def recentre(self, assign: DataFrame, centres: DataFrame, picked: DataFrame | None = None) -> DataFrame:
        """As recentre(), among the members that are `picked`. With a kept table the distances are those from the other members, else those to them."""
        go, come = ("back", "away") if self.table is not None else ("away", "back")
        members = assign.join(self.ends, "node").select("node", "cluster", "at", F.col(go).alias("go"), F.col(come).alias("come"))
        groups = members.groupBy("cluster", F.col("at").alias("other")).agg(F.count("*").alias("n"), F.sum("come").alias("come"))
        if picked is not None:
            members = members.join(picked.select("node").distinct(), "node", "left_semi")
        spots = members.select("cluster", "at").distinct()
        found = self.search(spots.select(F.col("at").alias("source")))
        found = found.select(F.col("node").alias("at"), F.col("source").alias("other"), "dist") if self.table is not None else found.select(F.col("source").alias("at"), F.col("node").alias("other"), "dist")
        sums = spots.join(found, "at").join(groups, ["cluster", "other"]).groupBy("cluster", "at").agg(F.sum("n").alias("n"), F.sum(F.col("n") * F.col("dist") + F.col("come")).alias("far"))
        # a member does not go to itself
        s = (F.col("n") - 1) * F.col("go") + F.col("far") - F.col("come")
        best = members.join(sums, ["cluster", "at"]).groupBy("cluster").agg(F.min_by("node", F.struct(s.alias("s"), "node")).alias("new"))
        return centres.join(best, "cluster", "left").select("cluster", F.coalesce("new", "center").alias("center"))

    def to_centres(self, assign: DataFrame, centres: DataFrame) -> DataFrame:
        """(cluster, d): every member's distance to its centre."""
        of = centres.join(self.ends, F.col("center") == F.col("node")).select("cluster", "center", F.col("at").alias("c_at"), F.col("back").alias("c_back"))
        rows = assign.join(self.ends, "node").join(F.broadcast(of), "cluster")  # k centres
        found = self.search(self.ends.select(F.col("at").alias("source"))).select(F.col("source").alias("at"), F.col("node").alias("c_at"), "dist")
        return rows.join(found, ["at", "c_at"]).select("cluster", F.when(F.col("node") == F.col("center"), 0).otherwise(F.col("away") + F.col("dist") + F.col("c_back")).cast("long").alias("d"))


def kmeans_graph(g: PropertyGraph, k: int, seed: int = 0, dist: DataFrame | LeafDistances | None = None, max_iter: int = 20, distances: str = "apsp", candidates: int | None = None, weight: Column | None = None) -> tuple[DataFrame, DataFrame]:
    """(assign, centres). The distance is dist(i, j, d), or that of shortest paths by `weight` (hops without).

    distances='apsp' keeps all pairs. 'sssp' searches on demand: from the k centres to assign, from the members to choose new centres; with `candidates`, from
    so many members of each cluster (lowest hash) and the old centre only, so that no n^2 table is made. In both, leaves stand where their neighbour is and are neither searched from nor paired.
    Rounds end when centres repeat, or at max_iter, as equal distances could make them cycle."""
    centres = cut(first_centres(g.nodes.select(F.col("node_id").alias("node")), k, seed))
    if dist is None:
        dist = LeafDistances(g, weight)
        dist = dist.keep() if distances == "apsp" else dist
    leafy, assign = isinstance(dist, LeafDistances), None
    for turn in range(max_iter):
        assign = cut(dist.nearest(centres) if leafy else assign_nearest(dist, centres))
        picked = None
        if leafy and dist.table is None and candidates:
            order = Window.partitionBy("cluster").orderBy(portable_hash(f"{seed}.{turn}", F.col("node")), "node")
            picked = assign.withColumn("k", F.row_number().over(order)).where(F.col("k") <= candidates).select("node").union(centres.select("center"))
        new = cut(dist.recentre(assign, centres, picked) if leafy else recentre(dist, assign, centres))
        if new.exceptAll(centres).limit(1).count() == 0:
            break
        centres = new
    return assign, centres


def kmeans_seeds(g: PropertyGraph, k: int, seeds: range | tuple, dist: DataFrame | None = None) -> DataFrame:
    """(seed, clusters, smallest, largest, spread): how much the first draw matters; spread is the distance from members to their centres, summed."""
    table = dist if dist is not None else LeafDistances(g).keep()
    rows = None
    for seed in seeds:
        assign, centres = kmeans_graph(g, k, seed, table)
        if dist is None:
            far = table.to_centres(assign, centres)
        else:
            far = assign.join(F.broadcast(centres), "cluster").join(dist, (F.col("node") == F.col("i")) & (F.col("center") == F.col("j")))  # k centres
        sizes = far.groupBy("cluster").agg(F.count("*").alias("n"), F.sum("d").alias("d")).agg(F.lit(int(seed)).alias("seed"), F.count("*").alias("clusters"), F.min("n").alias("smallest"), F.max("n").alias("largest"), F.sum("d").alias("spread"))
        rows = sizes if rows is None else rows.unionAll(sizes)
    return rows


def kmeans_points(points: DataFrame, k: int, seed: int = 0, rounds: int = 10, center: str = "mean", metric: str = "euclidean") -> DataFrame:
    """(id, cluster) for points(id, vec): squared Euclidean or cosine distance to centres that are means, or medoids of the members nearest to the mean.

    Sums per dimension are partial aggregates; an emptied cluster keeps its centre."""
    def dot(a, b):
        return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)

    def gap(a, b):
        if metric == "cosine":
            return 1 - dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))
        return F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x)

    p = points.select("id", F.transform("vec", lambda x: x.cast("double")).alias("vec"))
    start = p.orderBy(portable_hash(seed, F.col("id")), "id").limit(k)
    centres = cut(start.select((F.row_number().over(Window.orderBy("id")) - 1).cast("long").alias("cluster"), F.col("vec").alias("c")))
    for i in range(rounds + 1):
        near = p.join(F.broadcast(centres)).groupBy("id").agg(F.min_by("cluster", F.struct(F.round(gap("vec", "c"), 9), "cluster")).alias("cluster"), F.first("vec").alias("vec"))  # k centres
        if i == rounds:
            break
        means = near.select("cluster", F.posexplode("vec").alias("at", "x")).groupBy("cluster", "at").agg(F.avg("x").alias("x"))
        new = means.groupBy("cluster").agg(F.transform(F.array_sort(F.collect_list(F.struct("at", "x"))), lambda s: s["x"]).alias("new"))
        if center == "medoid":
            new = near.join(F.broadcast(new), "cluster").groupBy("cluster").agg(F.min_by("vec", F.struct(F.round(gap("vec", "new"), 9), "id")).alias("new"))  # k means
        centres = cut(centres.join(new, "cluster", "left").select("cluster", F.coalesce("new", "c").alias("c")))
    return near.select("id", "cluster")


def suggest_k(servers: int, mean_size: float) -> int:
    return max(1, round(servers / mean_size))


# ---- Markov clustering on sparse columns (i, j, v) ----


def stochastic(g: PropertyGraph, similarity: Column | None = None, self_loop: bool = True) -> DataFrame:
    """Columns sum to one; similarity is an expression over edge columns (1 without)."""
    cells = g.arcs().select(F.col("src").alias("i"), F.col("dst").alias("j"), (similarity if similarity is not None else F.lit(1.0)).cast("double").alias("v"))
    if self_loop:
        cells = cells.unionAll(g.nodes.select(F.col("node_id").alias("i"), F.col("node_id").alias("j"), F.lit(1.0).alias("v")))
    cells = cells.groupBy("i", "j").agg(F.sum("v").alias("v"))
    return cells.select("i", "j", (F.col("v") / F.sum("v").over(Window.partitionBy("j"))).alias("v"))


def expand(m: DataFrame, p: int = 2) -> DataFrame:
    out = m
    for _ in range(p - 1):
        right = m.select(F.col("i").alias("k"), "j", F.col("v").alias("w"))
        out = out.select("i", F.col("j").alias("k"), "v").join(right, "k").groupBy("i", "j").agg(F.sum(F.col("v") * F.col("w")).alias("v"))
    return out


def inflate(m: DataFrame, r: float) -> DataFrame:
    up = m.select("i", "j", F.pow("v", F.lit(float(r))).alias("v"))
    return up.select("i", "j", (F.col("v") / F.sum("v").over(Window.partitionBy("j"))).alias("v"))


def prune(m: DataFrame, eps: float = 0.0, keep_top: int | None = None) -> DataFrame:
    """Bound a column's length; the rest is scaled to sum to one again."""
    if eps:
        m = m.where(F.col("v") >= eps)
    if keep_top:
        m = m.withColumn("k", F.row_number().over(Window.partitionBy("j").orderBy(F.desc(F.round("v", 9)), "i"))).where(F.col("k") <= keep_top).drop("k")
    return m.select("i", "j", (F.col("v") / F.sum("v").over(Window.partitionBy("j"))).alias("v")) if eps or keep_top else m


# ---- Markov clustering by kinds of nodes: nodes with equal links to the same nodes stay equal in every round ----


def _kinds(g: PropertyGraph, similarity: Column | None) -> tuple[DataFrame, DataFrame]:
    """members(node, kind, n, second) and kinds' cells(i, j, v, own) of the stochastic matrix. A kind is named by its smallest node; n are its nodes and `second` its next one.

    v is the value between different nodes of two kinds (of a kind of one: that of the node itself), own the value of a node with itself, where i = j."""
    whole = cut(stochastic(g, similarity))
    raw = g.arcs().select(F.col("src").alias("i"), F.col("dst").alias("j"), (similarity if similarity is not None else F.lit(1.0)).cast("double").alias("v")).where("i <> j").groupBy("i", "j").agg(F.sum("v").alias("v"))
    loops = g.arcs().where("src = dst").select("src").distinct().withColumn("odd", F.lit(True))
    sides = raw.select(F.col("i").alias("node"), F.struct(F.lit(0).alias("side"), F.col("j").alias("other"), "v").alias("x")).unionAll(raw.select(F.col("j").alias("node"), F.struct(F.lit(1).alias("side"), F.col("i").alias("other"), "v")))
    sides = sides.groupBy("node").agg(F.array_sort(F.collect_list("x")).alias("links"))
    named = g.nodes.select(F.col("node_id").alias("node")).join(sides, "node", "left").join(loops, F.col("node") == F.col("src"), "left").withColumn("odd", F.when(F.col("odd"), F.col("node")))
    kinds = named.groupBy("links", "odd").agg(F.array_sort(F.collect_list("node")).alias("nodes")).select(F.col("nodes")[0].alias("kind"), F.size("nodes").cast("long").alias("n"), F.get("nodes", F.lit(1)).alias("second"), F.explode("nodes").alias("node"))
    members = cut(kinds)
    heads = members.where("node = kind").select("kind")
    cells = whole.join(heads.withColumnRenamed("kind", "i"), "i", "left_semi").join(heads.withColumnRenamed("kind", "j"), "j", "left_semi")
    several = heads.join(members.where("node = kind AND n > 1").select("kind"), "kind", "left_semi").withColumn("many", F.lit(True))
    cells = cells.join(several, (F.col("i") == F.col("kind")) & (F.col("i") == F.col("j")), "left")
    return members, cells.select("i", "j", F.when(F.col("many"), 0.0).otherwise(F.col("v")).alias("v"), F.when(F.col("i") == F.col("j"), F.col("v")).alias("own"))


def _kinds_to_nodes(members: DataFrame, best: DataFrame) -> DataFrame:
    """(node, cluster) for best(j, top, value, v, own): the best other kind of a kind's column, the value to its own other nodes and to the node itself."""
    value = lambda c: F.round(c, 9)
    mate = F.when(F.col("node") == F.col("kind"), F.col("second")).otherwise(F.col("kind"))
    tops = [F.struct(F.col("value").alias("x"), (-F.col("top")).alias("k")), F.when(F.col("n") > 1, F.struct(value("v").alias("x"), (-mate).alias("k"))), F.struct(value("own").alias("x"), (-F.col("node")).alias("k"))]
    rows = members.join(best, F.col("kind") == F.col("j"))
    return rows.select("node", (-F.array_max(F.filter(F.array(*tops), lambda t: t["x"].isNotNull()))["k"]).alias("cluster"))


def _mcl_kinds(members: DataFrame, cells: DataFrame, p: int, r: float, eps: float, max_iter: int, prune_eps: float, digits: int) -> DataFrame:
    """mcl() over kinds. With e the difference of own and v, a product's v is the sum over kinds of n v v, and v e and e v; its e is e e."""
    many = cut(members.where("node = kind").select("kind", "n"))
    m = cut(cells)
    n_of = lambda c: many.select(F.col("kind").alias(c), F.col("n").alias(f"n_{c}"))
    for _ in range(max_iter):
        extra = m.where("i = j").select(F.col("i").alias("k"), (F.col("own") - F.col("v")).alias("e"))
        out, left = m.select("i", "j", "v"), extra
        for _ in range(p - 1):
            right = m.where("v <> 0").select(F.col("i").alias("k"), "j", F.col("v").alias("w"))
            paths = out.select("i", F.col("j").alias("k"), "v").join(right, "k").join(n_of("k"), "k").select("i", "j", (F.col("v") * F.col("w") * F.col("n_k")).alias("v"))
            paths = paths.unionAll(out.join(extra.withColumnRenamed("k", "j"), "j").select("i", "j", F.col("v") * F.col("e")))
            paths = paths.unionAll(m.select("i", "j", "v").join(left.withColumnRenamed("k", "i"), "i").select("i", "j", F.col("v") * F.col("e")))
            out = paths.groupBy("i", "j").agg(F.greatest(F.sum("v"), F.lit(0.0)).alias("v"))
            left = left.withColumnRenamed("e", "f").join(extra, "k").select("k", (F.col("e") * F.col("f")).alias("e"))
        up = out.join(left, (F.col("i") == F.col("k")) & (F.col("i") == F.col("j")), "left").select("i", "j", F.pow("v", F.lit(float(r))).alias("v"), F.when(F.col("i") == F.col("j"), F.pow(F.greatest(F.col("v") + F.coalesce("e", F.lit(0.0)), F.lit(0.0)), F.lit(float(r)))).alias("own"))
        # a column has n nodes of every other kind, n - 1 of its own and itself
        weight = F.when(F.col("i") == F.col("j"), (F.col("n_i") - 1) * F.col("v") + F.col("own")).otherwise(F.col("n_i") * F.col("v"))
        total = F.sum(weight).over(Window.partitionBy("j"))
        kept = lambda c: F.when(F.col(c) / F.col("total") >= prune_eps, F.round(F.col(c) / F.col("total"), digits)).otherwise(0.0)
        new = up.join(n_of("i"), "i").withColumn("total", total).select("i", "j", kept("v").alias("v"), F.when(F.col("i") == F.col("j"), kept("own")).alias("own"))
        new = cut(new.where("i = j OR v <> 0"))
        was = m.select("i", "j", F.col("v").alias("w"), F.col("own").alias("o"))
        far = lambda a, b: F.abs(F.coalesce(a, F.lit(0.0)) - F.coalesce(b, F.lit(0.0)))
        gap = new.join(was, ["i", "j"], "full").agg(F.max(F.greatest(far("v", "w"), far("own", "o")))).first()[0]
        m = new
        if gap is None or gap < eps:
            break
    top = F.max(F.when((F.col("i") != F.col("j")) & (F.col("v") > 0), F.struct(F.round("v", 9).alias("x"), (-F.col("i")).alias("k"))))
    same = lambda c: F.max(F.when(F.col("i") == F.col("j"), F.col(c)))
    best = m.groupBy("j").agg(top.alias("t"), same("v").alias("v"), same("own").alias("own"))
    return _kinds_to_nodes(members, best.select("j", (-F.col("t.k")).alias("top"), F.col("t.x").alias("value"), "v", "own"))


def _mcl_kinds_tile(members: DataFrame, cells: DataFrame, p: int, r: float, eps: float, max_iter: int) -> DataFrame:
    """mcl_dense() over kinds that fit into one tile, in one task."""

    def whole(key, left, right):
        import pyarrow as pa

        ids, n = (np.array(c) for c in zip(*sorted(zip(left["kind"].to_pylist(), left["n"].to_pylist()))))
        at = {k: i for i, k in enumerate(ids.tolist())}
        v, own = np.zeros((len(ids), len(ids))), np.zeros(len(ids))
        for i, j, x, o in zip(*(right[c].to_pylist() for c in ("i", "j", "v", "own"))):
            v[at[i], at[j]] = x
            if i == j:
                own[at[i]] = o
        for _ in range(max_iter):
            e = own - v.diagonal()
            out, left_e = v, e
            for _ in range(p - 1):
                out, left_e = np.maximum((out * n) @ v + out * e + left_e[:, None] * v, 0), left_e * e
            mine, up = np.maximum(out.diagonal() + left_e, 0) ** r, out**r
            sums = n @ up - up.diagonal() + mine
            new, mine = up / sums, mine / sums
            gap = max(np.abs(new - v).max(), np.abs(mine - own).max())
            v, own = new, mine
            if gap < eps:
                break
        others = np.round(v, 9)
        np.fill_diagonal(others, -1)
        top = others.argmax(0)
        return pa.table({"j": pa.array(ids), "top": pa.array(ids[top]), "value": pa.array(others[top, np.arange(len(ids))]), "v": pa.array(v.diagonal().copy()), "own": pa.array(own)})

    one = F.lit(0).alias("g")
    best = members.where("node = kind").select(one, "kind", "n").groupBy("g").cogroup(cells.select(one, "*").groupBy("g")).applyInArrow(whole, "j long, top long, value double, v double, own double")
    return _kinds_to_nodes(members, best)


def mcl_assign(m: DataFrame) -> DataFrame:
    """(node, cluster): a column belongs to the row of its largest value, ties to the smaller row."""
    return m.groupBy(F.col("j").alias("node")).agg(F.max_by("i", F.struct(F.round("v", 9), -F.col("i"))).alias("cluster"))


def mcl(g: PropertyGraph, p: int = 2, r: float = 1.5, eps: float = 1e-5, similarity: Column | None = None, max_iter: int = 60, prune_eps: float = 1e-12, keep_top: int | None = None, digits: int = 12) -> DataFrame:
    """(node, cluster). Values are rounded to `digits` every round, so that equal flows stay equal whatever order sums are made in; less than
    prune_eps is dropped. keep_top bounds a column's length; without it, nodes with equal links are one kind, so that a hub's leaves cost a row and not their square."""
    if not keep_top:
        return _mcl_kinds(*_kinds(g, similarity), p, r, eps, max_iter, prune_eps, digits)
    m = cut(stochastic(g, similarity))
    for _ in range(max_iter):
        new = inflate(expand(m, p), r).where(F.col("v") >= prune_eps)
        new = cut((prune(new, 0.0, keep_top) if keep_top else new).withColumn("v", F.round("v", digits)))
        gap = new.withColumnRenamed("v", "w").join(m, ["i", "j"], "full").agg(F.max(F.abs(F.coalesce("w", F.lit(0.0)) - F.coalesce("v", F.lit(0.0))))).first()[0]
        m = new
        if gap is None or gap < eps:
            break
    return mcl_assign(m)


def mcl_dense(g: PropertyGraph, p: int = 2, r: float = 1.5, eps: float = 1e-5, similarity: Column | None = None, max_iter: int = 60, b: int | None = None, kinds: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
    """(node, cluster) as mcl(), with the matrix in dense tiles of b by b: products are joins on the inner tile number and numpy multiplication in tasks.

    A column's tiles meet in one task for inflation, so a round is a product, a sum by tile and one map over columns of tiles. A graph whose kinds of nodes fit into one tile (ONE_TILE at most,
    unless b says otherwise) goes through all rounds in one task. Refuses graphs whose dense matrix is out of reach."""
    from graphplace.operators.csr import prefix_sum
    from graphplace.operators.paths import MAX_DENSE_NODES, tile_size

    n = g.nodes.count()
    members, cells = kinds or _kinds(g, similarity)
    if members.where("node = kind").count() <= (b or ONE_TILE):
        return _mcl_kinds_tile(members, cells, p, r, eps, max_iter)
    if n > MAX_DENSE_NODES:
        raise ValueError(f"{n} nodes: a dense matrix needs n^2 cells; use mcl with keep_top")
    b = b or (max(1, n) if n <= ONE_TILE else tile_size(n))
    number = cut(prefix_sum(g.nodes.select(F.col("node_id").alias("node"), F.lit(1).cast("long").alias("one")), "node", "one", "at").select("node", "at"))
    cells = stochastic(g, similarity).join(number.select(F.col("node").alias("i"), F.col("at").alias("row")), "i").join(number.select(F.col("node").alias("j"), F.col("at").alias("col")), "j")
    cells = cells.select(F.floor(F.col("row") / b).alias("bi"), F.floor(F.col("col") / b).alias("bj"), (F.col("row") % b).alias("x"), (F.col("col") % b).alias("y"), "v")
    form = "bi long, bj long, tile binary, gap double"

    def table(rows):
        import pyarrow as pa

        return pa.table({"bi": pa.array([x[0] for x in rows], pa.int64()), "bj": pa.array([x[1] for x in rows], pa.int64()), "tile": pa.array([x[2].tobytes() for x in rows], pa.binary()), "gap": pa.array([x[3] for x in rows], pa.float64())})

    def fill(key, part):
        t = np.zeros((b, b))
        t[part["x"].to_numpy(), part["y"].to_numpy()] = part["v"].to_numpy()
        return table([(key[0].as_py(), key[1].as_py(), t, 1.0)])

    def load(x):
        return np.frombuffer(x.as_py(), np.float64).reshape(b, b)

    def multiply(batches):
        for batch in batches:
            yield from table([(i, j, load(x) @ load(y), 1.0) for i, j, x, y in zip(batch["bi"].to_pylist(), batch["bj"].to_pylist(), batch["ta"], batch["tb"])]).to_batches()

    def inflate_columns(new, old):
        tiles: dict[int, np.ndarray] = {}
        for i, t in zip(new["bi"].to_pylist(), new["tile"]):
            tiles[i] = tiles[i] + load(t) if i in tiles else load(t).copy()
        up = {i: t**r for i, t in tiles.items()}
        sums = np.maximum(sum(t.sum(0) for t in up.values()), 1e-300)
        was = {i: load(t) for i, t in zip(old["bi"].to_pylist(), old["tile"])}
        column = (new["bj"] if new.num_rows else old["bj"])[0].as_py()
        return table([(i, column, t / sums, float(np.abs(t / sums - was.get(i, 0)).max())) for i, t in up.items()])

    if n <= b:

        def whole(key, part):
            import pyarrow as pa

            from graphplace.baselines import serial

            t = np.zeros((n, n))
            t[part["x"].to_numpy(), part["y"].to_numpy()] = part["v"].to_numpy()
            return pa.table({"col": pa.array(np.arange(n)), "row": pa.array(serial.mcl(t, p, r, eps, max_iter))})

        found = cells.groupBy("bi").applyInArrow(whole, "col long, row long")
        return found.join(number.select("node", F.col("at").alias("col")), "col").join(number.select(F.col("node").alias("cluster"), F.col("at").alias("row")), "row").select("node", "cluster")
    m = cut(cells.groupBy("bi", "bj").applyInArrow(fill, form))
    for _ in range(max_iter):
        product = m
        for _ in range(p - 1):
            pairs = product.select("bi", F.col("bj").alias("k"), F.col("tile").alias("ta")).join(m.select(F.col("bi").alias("k"), "bj", F.col("tile").alias("tb")), "k")
            product = pairs.select("bi", "bj", "ta", "tb").mapInArrow(multiply, form)
        m = cut(product.groupBy("bj").cogroup(m.groupBy("bj")).applyInArrow(inflate_columns, form))
        if m.agg(F.max("gap")).first()[0] < eps:
            break

    def best(key, part):
        tops = [(i, load(t)) for i, t in sorted(zip(part["bi"].to_pylist(), part["tile"]), key=lambda x: x[0])]
        whole = np.round(np.concatenate([t for _, t in tops]), 9)
        rows = np.concatenate([i * b + np.arange(b) for i, _ in tops])
        import pyarrow as pa

        return pa.table({"col": pa.array(key[0].as_py() * b + np.arange(b)), "row": pa.array(rows[whole.argmax(0)])})

    found = m.groupBy("bj").applyInArrow(best, "col long, row long")
    return found.join(number.select("node", F.col("at").alias("col")), "col").join(number.select(F.col("node").alias("cluster"), F.col("at").alias("row")), "row").select("node", "cluster")


def contract(g: PropertyGraph, assign: DataFrame) -> PropertyGraph:
    """Clusters as nodes with summed capacities; links between clusters merged, those inside dropped."""
    a = assign.select(F.col("node").alias("node_id"), "cluster")
    nodes = g.nodes.join(a, "node_id").groupBy(F.col("cluster").alias("node_id")).agg(F.when(F.max(F.col("kind") == "server"), "server").otherwise("switch").alias("kind"), F.lit("cluster").alias("tier"), F.sum("cpu_cap").alias("cpu_cap"), F.sum("mem_cap").alias("mem_cap"), F.count("*").cast("string").alias("label"))
    e = g.edges.join(a.select(F.col("node_id").alias("u"), F.col("cluster").alias("cu")), "u").join(a.select(F.col("node_id").alias("v"), F.col("cluster").alias("cv")), "v").where("cu <> cv")
    e = e.groupBy(F.least("cu", "cv").alias("u"), F.greatest("cu", "cv").alias("v")).agg(F.sum("bw_cap").alias("bw_cap"), F.min("edge_id").alias("edge_id"))
    return PropertyGraph(nodes, e.select("edge_id", "u", "v", "bw_cap"), {**g.meta, "name": f"{g.meta.get('name')} by clusters"})


def expand_candidates(node_map: DataFrame, assign: DataFrame) -> DataFrame:
    """(vi_id, vnode, host): every member of the cluster that a request node was given, for node_map(vi_id, vnode, cluster)."""
    return node_map.join(assign.select("cluster", F.col("node").alias("host")), "cluster").select("vi_id", "vnode", "host")


#: Nodes of a matrix that one task holds (32 MB), and beyond which flow is sparse, with so many entries a column.
ONE_TILE, DENSE_NODES, SPARSE_COLUMN = 2048, 20_000, 64
#: Fabrics shaped as trees are clustered by flow, the others by K-Means.
TREE_SHAPED = ("pod_clos", "geo_tree")


def flow(g: PropertyGraph, similarity: Column | None = None, **kw) -> DataFrame:
    """(node, cluster) by flow over whole columns where the graph's nodes, or its kinds of nodes, are few enough; else over sparse columns of SPARSE_COLUMN entries."""
    if g.nodes.count() <= DENSE_NODES:
        return mcl_dense(g, similarity=similarity, **kw)
    kinds = _kinds(g, similarity)
    if kinds[0].where("node = kind").count() <= ONE_TILE:
        return mcl_dense(g, similarity=similarity, kinds=kinds, **kw)
    return mcl(g, similarity=similarity, keep_top=SPARSE_COLUMN, **kw)


def pick_clusterer(meta: dict) -> str:
    return "mcl" if meta.get("name") in TREE_SHAPED else "kmeans"


class ClusterCache:
    """Assignments kept as tables under a graph's fingerprint, so that a graph is clustered once for all requests. `seconds` has the time each took."""

    def __init__(self, spark: SparkSession):
        self.spark, self.kept, self.seconds = spark, {}, {}

    def fingerprint(self, g: PropertyGraph) -> str:
        row = g.edges.agg(F.sum(F.xxhash64("u", "v", "bw_cap").bitwiseAND(F.lit((1 << 40) - 1).cast("long"))).alias("h"), F.count("*").alias("n")).first()
        return f"{row['h']}:{row['n']}"

    def get(self, g: PropertyGraph, method: str | None = None, **kw) -> DataFrame:
        method = method or pick_clusterer(g.meta)
        key = (self.fingerprint(g), method, tuple(sorted(kw.items())))
        if key not in self.kept:
            begin = time.perf_counter()
            if method == "mcl":
                found = flow(g, **kw)
            else:
                found = kmeans_graph(g, **kw)[0]
            self.kept[key] = cut(found)
            self.seconds[key] = time.perf_counter() - begin
        return self.kept[key]


_caches: dict[str, ClusterCache] = {}


def cluster_once(g: PropertyGraph, **kw) -> DataFrame:
    """(node, cluster) by the topology rule, from the session's cache."""
    spark = g.nodes.sparkSession
    return _caches.setdefault(spark.sparkContext.applicationId, ClusterCache(spark)).get(g, **kw)


# ---- clusters of many small request graphs ----


def group_request(vi_id: int, vnodes: list[tuple], vedges: list[tuple], method: str, host_cpu: int, max_group_cpu: int | None = None, seed: int = 0) -> list[int]:
    """A group number per virtual node (id, kind, cpu, mem), by hop distances over the virtual links (id, from, to, bandwidth).

    K-Means with as many centres as the request needs hosts at least, or flow. max_group_cpu cuts larger groups, in order of ids."""
    import hashlib

    from graphplace.baselines import serial

    n = len(vnodes)
    at = {v[0]: i for i, v in enumerate(vnodes)}
    near = np.full((n, n), np.inf)
    np.fill_diagonal(near, 0)
    for _, u, v, _ in vedges:
        near[at[u], at[v]] = near[at[v], at[u]] = 1
    k = max(1, -(-sum(v[2] for v in vnodes) // max(1, host_cpu)))
    if k == 1 and not max_group_cpu:
        return [0] * n
    if method == "mcl":
        flow = (near <= 1).astype(float)
        label = serial.mcl(flow / flow.sum(0), 2, 1.3).tolist()
    else:
        order = sorted(range(n), key=lambda i: (hashlib.md5(f"{seed}:{vi_id}.{vnodes[i][0]}".encode()).hexdigest()[:8], vnodes[i][0]))
        label = serial.kmeans_graph(serial.hop_distances(near), sorted(order[: min(k, n)]))[0].tolist()
    if max_group_cpu:
        used: dict[int, tuple[int, int]] = {}
        for i, v in enumerate(vnodes):
            piece, cpu = used.get(label[i], (0, 0))
            if cpu and cpu + v[2] > max_group_cpu:
                piece, cpu = piece + 1, 0
            used[label[i]] = (piece, cpu + v[2])
            label[i] = label[i] * n + piece
    return label


def request_groups(packed: DataFrame, method: str, host_cpu: int, max_group_cpu: int | None = None) -> DataFrame:
    """Add `vgroup`, an array beside vnodes, to packed requests: every request is clustered on its own, in the task that has its row."""
    names = packed.columns

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            rows = batch.select(["vi_id", "vnodes", "vedges"]).to_pylist()
            made = [group_request(r["vi_id"], [tuple(x.values()) for x in r["vnodes"]], [tuple(x.values()) for x in r["vedges"]], method, host_cpu, max_group_cpu) for r in rows]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(made, pa.list_(pa.int64()))], [*names, "vgroup"])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in packed.schema.fields)
    return packed.mapInArrow(run, f"{fields}, vgroup array<bigint>")
